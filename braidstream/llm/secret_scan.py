"""Secret scan: fixed patterns plus a battery of randomness tests on long tokens.

The patterns (kinds ``assign``, ``access``, ``hex``) are taken leftmost and non-overlapping per
kind; matches that are too short are dropped afterwards. The battery adds spans of kind
``random``: every token of at least ``MIN_TOKEN`` characters that mixes two character classes
is read in the smallest encoding that can hold it (hexadecimal, base 32, base 62, base 64) and
must look like uniform noise there:

* a chi-squared test of the symbol counts against the uniform alphabet,
* a runs test above and below the alphabet's middle,
* a test of the lag-one serial correlation;

none of the three may reject randomness at ``REJECT`` after a Bonferroni correction. What
remains competes with ordinary text: the evidence against "this token is text" is the likelihood ratio of
uniform noise to the character frequencies of the rest of the document. Tokens of one document are
selected by the step-up procedure for such ratios with weights in proportion to the token's length, at a
nominal share ``FALSE_SHARE`` of false spans. That share would be a bound if the frequencies of text were known;
they are estimated from the document, with half a count added to each of 64 symbols, so in a document that is little
more than the token the ratio rests on that prior alone.

Defined results: a null text counts as empty and has no spans; very long texts are scanned whole, linear in their
length; spans that start together are ordered by kind, then end; empty tables give no rows;
repeated rows each give their row; other columns are never read, whatever their names.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter

from pyspark.sql import DataFrame

from braidstream.llm.common import map_batches

KINDS = ("assign", "access", "hex", "random")
RANK = {kind: i for i, kind in enumerate(KINDS)}
#: Fixed patterns.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")
MIN_VALUE, MIN_ACCESS, MIN_HEX = 8, 16, 32

MIN_TOKEN = 20
TOKEN = re.compile(rf"[A-Za-z0-9+/_-]{{{MIN_TOKEN},}}={{0,2}}")
REJECT, FALSE_SHARE = 0.001, 0.01

DIGITS, UPPER, LOWER = "0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Encodings from small to large alphabets.
ENCODINGS = (
    ("hex", DIGITS + "abcdef"),
    ("hex", DIGITS + "ABCDEF"),
    ("base32", UPPER + "234567"),
    ("base36", DIGITS + LOWER),
    ("base36", DIGITS + UPPER),
    ("base62", DIGITS + UPPER + LOWER),
    ("base64", UPPER + LOWER + DIGITS + "+/"),
    ("base64url", UPPER + LOWER + DIGITS + "-_"),
)
ORDER = [(name, {c: i for i, c in enumerate(alphabet)}, frozenset(alphabet)) for name, alphabet in ENCODINGS]

Span = tuple[str, int, int]


def infer_encoding(token: str) -> tuple[str, dict[str, int]] | None:
    """The smallest known alphabet that holds every symbol of ``token`` (padding aside)."""
    symbols = set(token.rstrip("="))
    return next(((name, index) for name, index, held in ORDER if symbols <= held), None)


def two_sided(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


def uniformity(values: list[int], size: int) -> float:
    """Upper tail of the chi-squared test against a uniform alphabet (Wilson-Hilferty)."""
    expected, free = len(values) / size, size - 1
    statistic = sum((n - expected) ** 2 for n in Counter(values).values()) / expected
    statistic += (size - len(set(values))) * expected
    z = ((statistic / free) ** (1 / 3) - (1 - 2 / (9 * free))) / math.sqrt(2 / (9 * free))
    return 0.5 * math.erfc(z / math.sqrt(2))


def runs(values: list[int], size: int) -> float:
    """Runs above and below the middle of the alphabet."""
    high = [v >= size / 2 for v in values]
    ups, downs, n = sum(high), len(high) - sum(high), len(high)
    if not ups or not downs:
        return 0.0
    mean = 2 * ups * downs / n + 1
    spread = (mean - 1) * (mean - 2) / (n - 1)
    seen = 1 + sum(a != b for a, b in zip(high, high[1:]))
    return two_sided((seen - mean) / math.sqrt(spread)) if spread > 0 else 1.0


def serial(values: list[int]) -> float:
    """Lag-one serial correlation."""
    n = len(values)
    mean = sum(values) / n
    total = sum((v - mean) ** 2 for v in values)
    if not total:
        return 0.0
    r = sum((a - mean) * (b - mean) for a, b in zip(values, values[1:])) / total
    return two_sided((r + 1 / n) * math.sqrt(n))


def battery(token: str) -> tuple[str, float] | None:
    """The token's encoding and the smallest p-value of the three tests, corrected for three."""
    if not (found := infer_encoding(token)):
        return None
    name, index = found
    values = [index[c] for c in token.rstrip("=")]
    return name, min(1.0, 3 * min(uniformity(values, len(index)), runs(values, len(index)), serial(values)))


def mixed(token: str) -> bool:
    """Two of the three classes of symbols, digits among them or capitals inside."""
    lower, upper, digit = (any(map(f, token)) for f in (str.islower, str.isupper, str.isdigit))
    return (digit and (lower or upper)) or (lower and upper and not token[1:].islower())


def selected(evidence: list[tuple[float, int]], share: float) -> set[int]:
    """Indices that the weighted e-value step-up procedure accepts.

    ``evidence`` holds the natural logarithm of each e-value and the token's length.
    """
    if not evidence:
        return set()
    mean = sum(n for _, n in evidence) / len(evidence)
    scored = sorted(((e + math.log(n / mean), i) for i, (e, n) in enumerate(evidence)), reverse=True)
    last = 0
    for rank, (e, _) in enumerate(scored, 1):
        if e >= math.log(len(evidence) / (share * rank)):
            last = rank
    return {i for _, i in scored[:last]}


def random_spans(text: str, share: float = FALSE_SHARE) -> list[Span]:
    """Spans of tokens that pass for noise and not for text."""
    tokens = [(m.start(), m.end(), m[0]) for m in TOKEN.finditer(text)]
    tokens = [t for t in tokens if mixed(t[2])]
    if not tokens:
        return []
    counts = Counter(text)
    total = len(text)
    for _, _, token in tokens:  # the rest of the document is the model of text
        counts.subtract(token)
        total -= len(token)
    evidence = []
    for _, _, token in tokens:
        tested = battery(token)
        body = token.rstrip("=")
        if tested is None or tested[1] < REJECT:
            evidence.append((-math.inf, len(token)))
            continue
        size = len(infer_encoding(token)[1])
        as_text = sum(math.log((counts[c] + 0.5) / (total + 64)) for c in body)
        evidence.append((-len(body) * math.log(size) - as_text, len(token)))
    return [("random", *tokens[i][:2]) for i in sorted(selected(evidence, share))]


def base_spans(text: str) -> list[Span]:
    """Spans of the fixed patterns."""
    spans = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= MIN_VALUE]
    spans += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if len(m[0]) >= MIN_ACCESS]
    return spans + [("hex", m.start(), m.end()) for m in HEX.finditer(text)]


def ordered(spans: list[Span]) -> list[Span]:
    return sorted(spans, key=lambda s: (s[1], RANK[s[0]], s[2]))


def joined(spans: list[Span]) -> str:
    return ",".join(f"{kind}:{start}:{end}" for kind, start, end in ordered(spans))


def scan_text(text: str | None) -> tuple[list[Span], list[Span]]:
    """The spans of the patterns, and those that the battery adds."""
    return base_spans(text or ""), random_spans(text or "")


def redacted(text: str | None, mark: str = "[secret]") -> str | None:
    """``text`` with every span, overlapping ones as one, replaced by ``mark``."""
    if text is None:
        return None
    base, more = scan_text(text)
    out, at = [], 0
    for _, start, end in ordered(base + more):
        if start >= at:
            out += [text[at:start], mark]
        at = max(at, end)
    return "".join([*out, text[at:]])


def scan(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """One row for each document: counts by kind and all spans with kind, start and end."""

    def make():
        def work(rows: dict[str, list]) -> dict[str, list]:
            out = {k: [] for k in ("doc_id", "n_assign", "n_access", "n_hex", "n_random", "base_sha256", "spans")}
            for key, text in zip(rows[id_column], rows[text_column]):
                base, more = scan_text(text)
                by = Counter(kind for kind, _, _ in base)
                out["doc_id"].append(key)
                for kind in KINDS[:3]:
                    out[f"n_{kind}"].append(by[kind])
                out["n_random"].append(len(more))
                out["base_sha256"].append(hashlib.sha256(joined(base).encode()).hexdigest())
                out["spans"].append(joined(base + more))
            return out

        return work

    schema = "doc_id long, n_assign long, n_access long, n_hex long, n_random long, base_sha256 string, spans string"
    return map_batches(docs, [id_column, text_column], schema, make)


def redact(docs: DataFrame, text_column: str = "text") -> DataFrame:
    """``docs`` with secrets masked in the text; every other column as it was, whatever its name. A null text stays null,
    an empty one empty, repeated rows stay repeated, and an empty table gives no rows."""
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)

    def make():
        return lambda rows: rows | {text_column: [redacted(t) for t in rows[text_column]]}

    return map_batches(docs, docs.columns, schema, make)
