"""Secret scan: base patterns, and a battery of randomness tests for everything else.

A candidate is a run of 16 or more characters of an encoding's alphabet that holds a letter, or a
part of such a run between its separators / + - _ that is as long. Its encoding is inferred from
its characters; one of a single case with separators is tested without them. The positions of its
characters in that alphabet (letters by frequency) are tested for chi-squared uniformity, for runs above and below the
middle, and for serial correlation; one without digits also for that lack. Fisher's method joins
the tests into one p-value of "uniformly random".

Random strings have uniform p-values, structured ones pile up near 0. From the p-values of the
whole corpus, each stratum (encoding, whether separators were taken out or digits lack, and length
class, as short strings give the tests little power) gets the lowest threshold at which the expected share of structured strings among the
flagged ones stays under `FALSE_SHARE`: the flagged ones that the uniform part explains are
estimated from the upper half of the p-values.
"""

from __future__ import annotations

import hashlib
import math
import re
import string
from bisect import bisect_right
from collections import Counter
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flexseg.llm.common import tidy

#: Kinds in the order in which spans that start together are listed.
KINDS = ("assign", "access", "hex", "random")
BASE = KINDS[:3]

ASSIGN = re.compile(
    r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE
)
ASSIGN_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
#: The look-behind starts candidates at the beginning of a run only.
CANDIDATE = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{16,}")
SEPARATORS = re.compile(r"[+/_-]+")

#: Letters by how frequent they are in text: fixed values. Groups of neighbours then differ most
#: where a string is made of words; of a uniformly random one every order is as good.
LETTERS = "etaoinshrdlucmfwypvbgkjqxz"
ALPHABETS = {
    "hex": "0123456789abcdef",
    "base32": LETTERS.upper() + "234567",
    "base36": LETTERS + "0123456789",
    "base64": LETTERS + LETTERS.upper() + "0123456789+/",
}
#: Lower ends of the length classes.
LENGTHS = (16, 24, 32, 48)
#: Bins of the p-value; the most structured strings among the flagged; candidates that stand for
#: what is believed of a stratum before any is seen: uniform ones, and structured ones (in bin 0).
BINS, FALSE_SHARE, PRIOR = 20, 0.10, (2.0, 18.0)
#: What takes the place of a secret in a cleaned text.
MASK = "[SECRET]"


def encoding_of(token: str) -> tuple[str, list[int]] | None:
    """The smallest alphabet that holds the token, and its characters' positions in it.

    Of a token of one case with separators, it is that of the rest, if this is long enough. The
    name ends in "-" then, and in "~" if there are no digits, as such tokens are strata of their own.
    """
    own = set(token)
    digits, upper, lower = (any(c in s for c in own) for s in (string.digits, string.ascii_uppercase, string.ascii_lowercase))
    if not (upper or lower):
        return None
    mark = "" if digits else "~"
    if upper and lower:
        token = token.replace("-", "+").replace("_", "/")
        return "base64" + mark, [ALPHABETS["base64"].index(c) for c in token]
    if SEPARATORS.search(token):
        token, mark = SEPARATORS.sub("", token), "-" + mark
        if len(token) < LENGTHS[0]:
            return None
    for name, folded in (("hex", token.lower()), ("base32", token), ("base36", token.lower())):
        if set(folded) <= set(ALPHABETS[name]):
            return name + mark, [ALPHABETS[name].index(c) for c in folded]
    return None


def _normal_tail(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


def chi_squared_p(places: list[int], size: int) -> float:
    """Uniformity over equal groups of the alphabet, at least four characters expected in each."""
    groups = max(2, min(size, len(places) // 4))
    counts, share = Counter(x * groups // size for x in places), Counter(x * groups // size for x in range(size))
    n, free = len(places), groups - 1
    value = sum((counts[g] - n * share[g] / size) ** 2 / (n * share[g] / size) for g in range(groups))
    # Wilson and Hilferty's normal approximation of the upper tail.
    z = ((value / free) ** (1 / 3) - (1 - 2 / (9 * free))) / math.sqrt(2 / (9 * free))
    return 0.5 * math.erfc(z / math.sqrt(2))


def runs_p(places: list[int], size: int) -> float:
    """Number of runs above and below the alphabet's middle, two-sided."""
    sides = [2 * x >= size for x in places]
    up = sum(sides)
    down = len(sides) - up
    n = up + down
    if not up or not down:
        return 2.0 ** (1 - n)
    runs = 1 + sum(a != b for a, b in zip(sides, sides[1:]))
    mean = 1 + 2 * up * down / n
    spread = math.sqrt(max(1e-9, (mean - 1) * (mean - 2) / (n - 1)))
    return _normal_tail((runs - mean) / spread)


def serial_p(places: list[int]) -> float:
    """Correlation of neighbours, two-sided."""
    n, mean = len(places), sum(places) / len(places)
    square = sum((x - mean) ** 2 for x in places)
    if not square:
        return 0.0
    r = sum((a - mean) * (b - mean) for a, b in zip(places, places[1:])) / square
    return _normal_tail((r + 1 / n) * math.sqrt(n))


def randomness(token: str) -> tuple[str, float] | None:
    """Encoding and joint p-value of being uniformly random; None if it is no candidate."""
    found = encoding_of(token)
    if found is None:
        return None
    name, places = found
    alphabet = ALPHABETS[name.rstrip("-~")]
    size = len(alphabet)
    each = [chi_squared_p(places, size), runs_p(places, size), serial_p(places)]
    if name.endswith("~"):
        each.append((1 - sum(c.isdigit() for c in alphabet) / size) ** len(places))
    x = -sum(math.log(max(p, 1e-300)) for p in each)
    return name, math.exp(-x) * sum(x**k / math.factorial(k) for k in range(len(each)))


def length_class(length: int) -> int:
    return max(x for x in LENGTHS if x <= length)


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans of the base patterns, leftmost and non-overlapping within each kind."""
    spans = []
    low = text.lower()
    if any(w in low for w in ASSIGN_WORDS):
        spans += [("assign", *m.span()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        spans += [("access", *m.span()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    spans += [("hex", *m.span()) for m in HEX.finditer(text)]
    return sorted(spans, key=lambda s: (s[1], KINDS.index(s[0])))


def parts(token: str) -> list[tuple[int, int]]:
    """Spans of a run and its parts that may be a secret of their own, longest first.

    These are the whole, what lies between slashes, the same without what stands before its first
    other separator, and what lies between separators of any kind.
    """
    found = {(0, len(token))}
    if SEPARATORS.search(token):
        for m in re.finditer(r"[^/]+", token):
            found.add(m.span())
            first = SEPARATORS.search(token, *m.span())
            if first:
                found.add((first.end(), m.end()))
        found.update(m.span() for m in re.finditer(r"[^+/_-]+", token))
    return sorted((x for x in found if x[1] - x[0] >= LENGTHS[0]), key=lambda x: (x[0] - x[1], x[0]))


def candidates(text: str) -> list[tuple[int, int, str, int, float]]:
    """Start, end, encoding, length class and p-value of every candidate, longest first in a run."""
    found = []
    for m in CANDIDATE.finditer(text):
        for a, b in parts(m[0]):
            tested = randomness(m[0][a:b])
            if tested:
                found.append((m.start() + a, m.start() + b, tested[0], length_class(b - a), tested[1]))
    return found


def thresholds(docs: DataFrame) -> dict[tuple[str, int], float]:
    """The p-value from which each stratum is flagged, from all texts of the corpus."""

    def count(batches):
        for batch in batches:
            seen: Counter = Counter()
            for text in batch.column(0):
                for _, _, name, length, p in candidates(text.as_py() or ""):
                    seen[name, length, min(BINS - 1, int(p * BINS))] += 1
            keys = sorted(seen)
            yield pa.RecordBatch.from_arrays(
                [pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int32()), pa.array([k[2] for k in keys], pa.int32()), pa.array([seen[k] for k in keys], pa.int64())],
                ["encoding", "length", "bin", "n"],
            )

    rows = docs.select("text").mapInArrow(tidy(count), "encoding string, length int, bin int, n long")
    strata: dict[tuple[str, int], list[int]] = {}
    for r in rows.groupBy("encoding", "length", "bin").agg(F.sum("n").alias("n")).collect():
        strata.setdefault((r["encoding"], r["length"]), [0] * BINS)[r["bin"]] = r["n"]
    return {k: threshold(v) for k, v in strata.items()}


def threshold(counts: list[int]) -> float:
    """The lowest bin edge from which the excess over the uniform part is small enough.

    The counts are added to those of PRIOR, so a stratum of few candidates has the edge of that
    (1 / BINS) and one of many its own, and nothing switches between the two.
    """
    counts = [n + PRIOR[0] / BINS + (0.0 if i else PRIOR[1]) for i, n in enumerate(counts)]
    uniform = sum(counts[BINS // 2 :]) / (BINS - BINS // 2)
    for edge in range(BINS):
        flagged = sum(counts[edge:])
        if 1 - min(1.0, uniform * (BINS - edge) / flagged) <= FALSE_SHARE:
            return max(edge / BINS, 1e-6)
    return 1.0


#: The threshold of a stratum without candidates.
PLAIN_THRESHOLD = threshold([0] * BINS)


def all_spans(text: str, limits: dict[tuple[str, int], float]) -> list[tuple[str, int, int]]:
    """Base spans and flagged candidates that no base span or longer one holds, by start and kind."""
    spans, more = base_spans(text), []
    starts, reach = [s[1] for s in spans], list(accumulate((s[2] for s in spans), max))
    for a, b, name, length, p in candidates(text):
        # Of the base spans that start no later, one reaches as far as the candidate or further.
        at = bisect_right(starts, a)
        if p < limits.get((name, length), PLAIN_THRESHOLD) or (at and reach[at - 1] >= b):
            continue
        # The longest of a run come first, and runs come in order.
        if not any(s <= a and b <= e for _, s, e in more[-8:]):
            more.append(("random", a, b))
    return sorted(spans + more, key=lambda s: (s[1], KINDS.index(s[0])))


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def cleaned(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with every secret, or stretch of overlapping ones, masked."""
    parts, at = [], 0
    for _, a, b in spans:
        if b <= at:
            continue
        if a >= at:
            parts += [text[at:a], MASK]
        at = b
    return "".join([*parts, text[at:]])


def scan(docs: DataFrame) -> DataFrame:
    """Digest of every whole text: counts and hash of the base spans, and all spans.

    A null text is empty. Rows are independent of each other but for the strata's thresholds,
    so repeated rows give equal results; an empty table gives none.
    The thresholds come from all texts of the table, so the same string can be flagged in one
    table and not in another whose other strings differ.
    """
    limits = thresholds(docs)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                found = [all_spans(t or "", limits) for t in part.column(1).to_pylist()]
                base = [[s for s in x if s[0] in BASE] for x in found]
                yield pa.RecordBatch.from_arrays(
                    [part.column(0)]
                    + [pa.array([sum(s[0] == k for s in x) for x in base], pa.int64()) for k in BASE]
                    + [pa.array([hashlib.sha256(joined(x).encode()).hexdigest() for x in base]), pa.array([joined(x) for x in found])],
                    ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
                )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(tidy(run), f"doc_id {kind}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame) -> DataFrame:
    """`docs` with the secrets of every text masked and `n_chars`, if there, counted anew."""
    limits = thresholds(docs)
    columns, text = docs.columns, docs.columns.index("text")

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = [t if t is None else cleaned(t, all_spans(t, limits)) for t in part.column(text).to_pylist()]
                arrays = list(part.columns)
                arrays[text] = pa.array(texts, part.schema.field(text).type)
                yield pa.RecordBatch.from_arrays(arrays, columns)

    out = docs.mapInArrow(tidy(run), docs.schema)
    if "n_chars" in columns:
        kind = docs.schema["n_chars"].dataType
        out = out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text").cast(kind)))
    return out.select(*[f"`{c}`" for c in columns])
