"""The incremental executor: micro-batches over stores that are tables.

Rows are processed in the order ``(batch, arrival, relation, row id)``. A result is made in exactly one batch,
by its last processed component: that component starts a chain over what was processed before it.
A row that comes late therefore still meets everything that is retained, and nothing else has to be kept
for it. Windows are tested on arrival times, not on processing order. With ``late="probes"`` results are made by
their latest arrival instead, and the probes of every hop are kept for the delay, so that a stored row that
comes late is met by the probes that have passed.

Every batch writes its own partition of every store and of the sink, and at its end a manifest: newest
arrivals, dropped rows, what each partition holds at most, schemas. A batch reads the manifest of the batch
before it and nothing else that lives longer than itself, so a batch that is repeated, by the same object or
by another process, gets the same watermark, replaces what it wrote and counts nothing twice. Partitions
are deleted by the watermark from before the batch, under which a repetition does not need them either.
Rows later than the allowed delay are dropped and counted.
"""

from __future__ import annotations

import json
import time
import uuid
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from braidstream.functions.arrival import EXPIRES, KEY, micros
from braidstream.operators import execute, local_join
from braidstream.plans.model import JoinQuery, Resources, Stats
from braidstream.plans.probe_order import greedy_orders
from braidstream.plans.tree import Fused, Leaf, Node
from braidstream.sources.tables import SharedFiles, observed, shared_folder, upsert_batch

SEQ, AT = "_seq", "_at"


@dataclass
class Manifest:
    """What the next batch has to know: newest arrival by relation, rows dropped so far, the largest arrival (inputs
    and kept probes) or expiry (inner results) of every retained partition, and the schemas of all tables."""

    newest: dict[str, int] = field(default_factory=dict)
    dropped: int = 0
    tops: dict[str, dict[str, int]] = field(default_factory=dict)
    schemas: dict[str, str] = field(default_factory=dict)


@dataclass(frozen=True)
class Report:
    """One batch: when its rows came in, when its results were in the sink, and how many there were."""

    batch_id: int
    ingest_us: int
    sink_us: int
    results: int


@dataclass
class Incremental:
    """A continuous query over tables in ``folder``; call ``step`` with the new rows of each relation.

    Nothing but the arguments is needed to go on after a restart: make a new object over the same folder.
    """

    spark: SparkSession
    q: JoinQuery
    tree: Fused
    folder: str
    delay_s: float = 0.0
    stats: Stats | None = None
    local: str = "auto"
    late: str = "stored"
    tasks: int = 4

    def __post_init__(self):
        if self.late not in ("stored", "probes"):
            raise ValueError(f"unknown way for late rows: {self.late}")
        self.stats = self.stats or execute.even_stats(self.q)
        self.nodes = [*self.tree.inner(), self.tree]
        self.places = {str(n): f"{self.folder}/{'sink' if n == self.tree else f'store_{i}'}" for i, n in enumerate([*map(Leaf, self.q.names), *self.nodes])}
        self.orders = {n: greedy_orders(n, self.stats, Resources(self.tasks)) for n in self.nodes}
        if self.late == "probes":
            kept = [self._kept(n, c, i) for n in self.nodes for c, o in self.orders[n].items() for i in range(1, len(o))]
            self.places |= {name: f"{self.folder}/probes_{i}" for i, name in enumerate(kept)}
        self.files = SharedFiles(self.spark)
        self.now = Manifest()

    @staticmethod
    def _kept(node: Node, start: Node, hop: int) -> str:
        return f"probes {node} from {start} before {hop}"

    def manifest(self, before: int | None = None) -> Manifest:
        """The newest manifest, or the newest of the batches ``before`` one."""
        done = [int(name) for name in self.files.names(f"{self.folder}/manifest") if name.isdigit()]
        done = [n for n in done if before is None or n < before]
        return Manifest(**json.loads(self.files.read(f"{self.folder}/manifest/{max(done)}"))) if done else Manifest()

    @property
    def dropped(self) -> int:
        """Rows that came later than the delay."""
        return self.manifest().dropped

    def retained(self) -> set[tuple[str, int]]:
        """Stores and batches whose partitions are still there."""
        return {(name, int(batch)) for name, tops in self.manifest().tops.items() for batch in tops}

    def watermark(self, state: Manifest) -> int | None:
        """No relation will bring rows older than this: the slowest relation's newest arrival less the delay."""
        if len(state.newest) < len(self.q.names):
            return None
        return min(state.newest.values()) - int(self.delay_s * 1_000_000)

    def prepared(self, name: str, delta: DataFrame, batch_id: int) -> DataFrame:
        rows = execute.store(self.q.with_frames({name: delta}), name)
        place = F.lit(batch_id if self.late == "stored" else 0).cast("long")
        seq = F.struct(place.alias("batch"), F.col(KEY)["at"].alias("at"), F.col(KEY)["rel"].alias("rel"), F.col(KEY)["rid"].alias("rid"))
        return rows.withColumns({SEQ: seq, AT: F.col(KEY)["at"]}).drop(KEY)

    def put(self, name: str, rows: DataFrame, batch_id: int, top: str | None = AT) -> dict:
        """Write a batch's partition; its rows and largest ``top`` are counted on the way, or from the files if that failed."""
        seen = Observation()
        facts = [F.count(F.lit(1)).alias("rows"), *([F.max(top).alias("top")] if top else [])]
        self.files.delete(f"{self.places[name]}/batch_id={batch_id}")  # of an attempt that failed
        upsert_batch(rows.observe(seen, *facts), self.places[name], batch_id)
        self.now.schemas[name] = rows.schema.json()
        found = observed(seen, "rows", *(["top"] if top else [])) or self.table(name, [batch_id]).agg(*facts).first().asDict()
        if found.get("top") is not None:
            self.now.tops.setdefault(name, {})[str(batch_id)] = found["top"]
        return found

    def table(self, name: str, batches: list[int] | None = None, state: Manifest | None = None) -> DataFrame:
        """A store, or some of its partitions."""
        state = state or self.now
        schema = StructType.fromJson(json.loads(state.schemas[name])).add("batch_id", "long")
        rows = self.spark.read.schema(schema).parquet(self.places[name])
        return rows if batches is None else rows.filter(F.col("batch_id").isin(batches))

    def reached(self, node: Node, oldest: int) -> list[int]:
        """Partitions of a store that a row which arrived at ``oldest`` or later can meet."""
        tops = self.now.tops.get(str(node), {})
        if not isinstance(node, Leaf):
            return [int(b) for b, top in tops.items() if top > oldest]
        window = self.q.relation(node.name).window
        return [int(b) for b, top in tops.items() if window is None or top > oldest - int(window * 1_000_000)]

    def hop(self, rows: DataFrame, met: tuple[str, ...], target: Node, held: DataFrame) -> DataFrame:
        """Extend probes by what a store holds from before them.

        Where a hop has windows on both sides but no equality, bins as wide as the largest of them make
        a probe meet three bins of the store: rows may be processed out of order, so both neighbours count.
        """
        held = held.drop("batch_id").withColumnsRenamed({SEQ: "_store_seq", AT: "_store_at", EXPIRES: "_store_expires"})
        conditions = [F.col("_store_seq") < F.col(SEQ), F.greatest(AT, "_store_at") < F.least(EXPIRES, "_store_expires")]
        predicates = self.q.between(met, target.leaves)
        windows = [self.q.relation(n).window for n in (*met, *target.leaves)]
        if None not in windows and not any(p.equi for p in predicates):
            width = max(1, int(max(windows) * 1_000_000))
            now = execute.time_bin(F.col(AT), width)
            rows = rows.withColumn("_probe_bin", F.explode(F.array(now - 1, now, now + 1)))
            held = held.withColumn("_time_bin", execute.time_bin(F.col("_store_at"), width))
            conditions.insert(0, F.col("_probe_bin") == F.col("_time_bin"))
        rows = local_join.join(rows, held, predicates, conditions, self.local, self.tasks, F.col("_store_seq"))
        rows = rows.withColumns({AT: F.greatest(AT, "_store_at"), EXPIRES: F.least(EXPIRES, "_store_expires")})
        return rows.drop("_store_seq", "_store_at", "_store_expires", "_probe_bin", "_time_bin")

    def chain(self, node: Fused, start: Node, batch_id: int, oldest: int, limit: int | None) -> DataFrame:
        """New results of an operator whose chain begins with a row of ``start``."""
        order = self.orders[node][start]
        rows, met = self.table(str(start), [batch_id]).drop("batch_id"), start.leaves
        for i, target in enumerate(order[1:], 1):
            new = rows
            if self.late == "probes":
                name = self._kept(node, start, i)
                past = [int(b) for b, top in self.now.tops.get(name, {}).items() if int(b) != batch_id and (limit is None or top >= limit)]
                self.put(name, new, batch_id)
                new = self.table(name, [batch_id]).drop("batch_id")
                rows = self.hop(new, met, target, self.table(str(target), self.reached(target, oldest)))
                if past and str(batch_id) in self.now.tops.get(str(target), {}):
                    kept = self.table(name, past).drop("batch_id")
                    rows = rows.unionByName(self.hop(kept, met, target, self.table(str(target), [batch_id])))
            else:
                rows = self.hop(new, met, target, self.table(str(target), self.reached(target, oldest)))
            met = (*met, *target.leaves)
        return rows

    def step(self, batch_id: int, deltas: dict[str, DataFrame]) -> Report:
        """Process the new rows of every relation."""
        began = time.time_ns() // 1_000
        state = self.manifest(before=batch_id)
        limit = self.watermark(state)
        self.now = Manifest(dict(state.newest), state.dropped, {n: dict(t) for n, t in state.tops.items()}, dict(state.schemas))
        self.evict(limit)
        oldest = []
        for name in self.q.names:
            seen = Observation()
            late = F.lit(False) if limit is None else F.col(AT) < limit
            came = self.prepared(name, deltas[name], batch_id)
            wanted = F.max(AT).alias("newest"), F.min(F.when(~late, F.col(AT))).alias("oldest"), F.count_if(late).alias("late")
            rows = came.observe(seen, *wanted)
            self.put(name, rows if limit is None else rows.filter(F.col(AT) >= limit), batch_id)
            facts = observed(seen, "newest", "oldest", "late") or came.agg(*wanted).first().asDict()
            self.now.dropped += facts["late"]
            if facts["newest"] is not None:
                self.now.newest[name] = max(self.now.newest.get(name, facts["newest"]), facts["newest"])
            oldest += [facts["oldest"]] if facts["oldest"] is not None else []
        found = {"rows": 0}
        for node in self.nodes:
            parts = execute.merged([self.chain(node, c, batch_id, min(oldest, default=0), limit) for c in node.children])
            last = node == self.tree
            found = self.put(str(node), execute.project(self.q, parts) if last else parts, batch_id, None if last else EXPIRES)
        self.files.write(f"{self.folder}/manifest/{batch_id}", json.dumps(vars(self.now)))
        for name in self.files.names(f"{self.folder}/manifest"):
            if name.isdigit() and int(name) < batch_id - 1:
                self.files.delete(f"{self.folder}/manifest/{name}")
        return Report(batch_id, began, time.time_ns() // 1_000, found["rows"])

    def evict(self, limit: int | None) -> list[tuple[str, int]]:
        """Delete partitions that no row at ``limit`` or later can meet."""
        gone = []
        if limit is None:
            return gone
        windows = {str(Leaf(r.name)): r.window for r in self.q.relations}
        for name, tops in self.now.tops.items():
            for batch, top in list(tops.items()):
                if name in windows:
                    over = windows[name] is not None and top <= limit - int(windows[name] * 1_000_000)
                else:
                    over = top < limit if name.startswith("probes ") else top <= limit
                if over:
                    self.files.delete(f"{self.places[name]}/batch_id={batch}")
                    del tops[batch]
                    gone.append((name, int(batch)))
        return gone

    def results(self) -> DataFrame:
        return self.table(str(self.tree), state=self.manifest()).drop("batch_id")

    def tagged(self, streams: dict[str, DataFrame]) -> DataFrame:
        """All relations as one stream: a tag and one struct column per relation."""
        parts = []
        for name in self.q.names:
            columns = [F.lit(name).alias("relation")]
            for other in self.q.names:
                packed = F.struct(*streams[other].columns)
                empty = streams[other].select(packed.alias("x")).schema["x"].dataType
                columns.append(packed.alias(other) if other == name else F.lit(None).cast(empty).alias(other))
            parts.append(streams[name].select(*columns))
        return execute.merged(parts)

    def start(self, streams: dict[str, DataFrame], **trigger):
        """Run on streams; the checkpoint makes a restarted query go on with the batch that was open."""

        def step(batch: DataFrame, batch_id: int) -> None:
            held = batch.persist()
            try:
                self.step(batch_id, {n: held.filter(F.col("relation") == n).select(f"{n}.*") for n in self.q.names})
            finally:
                held.unpersist()

        writer = self.tagged(streams).writeStream.foreachBatch(step).option("checkpointLocation", f"{self.folder}/checkpoint")
        return writer.trigger(**(trigger or {"availableNow": True})).start()


def replay_in_batches(q: JoinQuery, tree: Fused, batches: int, delay_s: float = 0.0, late: str = "stored", repeat: tuple[int, ...] = (), reports: list[Report] | None = None) -> DataFrame:
    """Feed a query's tables in micro-batches, rows out of order by less than the delay.

    Batches in ``repeat`` are processed a second time by a new object, as after a failure; ``reports`` gets one
    entry for each batch.
    """
    spark = q.relations[0].df.sparkSession
    folder = f"{shared_folder(spark)}/incremental-{uuid.uuid4().hex}"
    moved, spans = {}, []
    for r in q.relations:
        rows = r.df.filter(r.where) if r.where else r.df
        jitter = F.pmod(F.xxhash64(F.expr(r.rid) if r.rid else F.struct(*rows.columns)), F.lit(max(1, int(delay_s * 1_000_000))))
        moved[r.name] = rows.withColumn("_processed", micros(F.expr(r.arrival)) + (jitter if delay_s else F.lit(0)))
        spans.append(moved[r.name].agg(F.min("_processed").alias("a"), F.max("_processed").alias("b")))
    ends = execute.merged(spans).agg(F.min("a").alias("a"), F.max("b").alias("b")).first()
    first, width = ends["a"] or 0, ((ends["b"] or 0) - (ends["a"] or 0)) // batches + 1
    plain = replace(q, relations=tuple(replace(r, where=None) for r in q.relations))
    run = Incremental(spark, plain, tree, folder, delay_s, late=late)
    for i in range(batches):
        due = (F.col("_processed") >= first + i * width) & (F.col("_processed") < first + (i + 1) * width)
        deltas = {n: df.filter(due).drop("_processed") for n, df in moved.items()}
        report = run.step(i, deltas)
        if i in repeat:
            run = Incremental(spark, plain, tree, folder, delay_s, late=late)
            report = run.step(i, deltas)
        if reports is not None:
            reports.append(report)
    return run.results()
