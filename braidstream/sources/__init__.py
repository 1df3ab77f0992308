"""Tables, replayed streams, sinks and the experiment workloads."""
