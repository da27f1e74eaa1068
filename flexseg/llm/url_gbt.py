"""URL filter: host and path rules, and gradient-boosted trees for the URLs without a rule.

The trees read lexical features of the URL (lengths, depth, digit ratio, entropy, parameter
counts) and suffix statistics (how often labelled URLs with the same last one or two host labels
are blocked). They are trained on the URLs that a rule labels. Everything is done with DataFrame
functions: one aggregation gives the gradient histograms of a tree's level, and the finished trees
become one column expression.
"""

from __future__ import annotations

import math
import string
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flexseg.llm.common import cut, small

#: Verdict, host and path of every rule.
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)
#: Labelled URLs trained on, in expectation; trees, their depth, bins of a feature, step size.
FIT_URLS, TREES, DEPTH, BINS, STEP = 20_000, 8, 3, 16, 0.4
#: Weight of the overall rate in a suffix's rate, and of nothing in a leaf's value; folds of the
#: labelled URLs, of which the others give a URL's suffix rates in training.
PRIOR, RIDGE, FOLDS = 10.0, 1.0, 4

NUMERIC = (
    "url_length", "host_length", "path_length", "host_labels", "path_depth", "digit_ratio", "host_digit_ratio",
    "entropy", "parameters", "hyphens", "fragment", "last_rate", "last_two_rate",
)


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host, A-Z in lower case, and path; both empty for a null URL or one without `://`."""
    pattern = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    host = F.translate(F.regexp_extract(url, pattern, 1), string.ascii_uppercase, string.ascii_lowercase)
    return F.coalesce(host, F.lit("")), F.coalesce(F.regexp_extract(url, pattern, 2), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """Verdict and text of the longest rule that fits, or nulls."""
    verdict, text = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, own, start in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == own) | host.endswith("." + own)) & path.startswith(start)
        verdict, text = F.when(fits, kind).otherwise(verdict), F.when(fits, own + start).otherwise(text)
    return verdict, text


def _count(text: Column, characters: str) -> Column:
    """How many of the given characters a text holds."""
    return F.length(text) - F.length(F.translate(text, characters, ""))


def _ratio(part: Column, whole: Column) -> Column:
    return F.when(whole > 0, part / F.greatest(whole, F.lit(1))).otherwise(0.0)


def entropy(text: Column) -> Column:
    """Shannon entropy of a text's characters in bits."""
    n = F.greatest(F.length(text), F.lit(1)).cast("double")
    shares = F.transform(F.array_distinct(F.split(text, "")), lambda c: F.when(c == "", 0.0).otherwise((F.length(text) - F.length(F.replace(text, c, F.lit("")))) / n))
    return F.aggregate(shares, F.lit(0.0), lambda s, p: s - F.when(p > 0, p * F.log2(F.greatest(p, F.lit(1e-9)))).otherwise(0.0))


def features(pages: DataFrame) -> DataFrame:
    """`pages` (page_id, url) with host, path, suffixes and the lexical features."""
    url = F.coalesce("url", F.lit(""))
    host, path = host_and_path(F.col("url"))
    labels = F.split("host", r"\.")
    rows = pages.select("page_id", "url", host.alias("host"), path.alias("path"))
    return rows.withColumns({
        "last": F.substring_index("host", ".", -1),
        "last_two": F.substring_index("host", ".", -2),
        "url_length": F.length(url).cast("double"),
        "host_length": F.length("host").cast("double"),
        "path_length": F.length("path").cast("double"),
        "host_labels": F.size(labels).cast("double"),
        "path_depth": _count(F.col("path"), "/").cast("double"),
        "digit_ratio": _ratio(_count(url, string.digits), F.length(url)),
        "host_digit_ratio": _ratio(_count(F.col("host"), string.digits), F.length("host")),
        "entropy": entropy(url),
        "parameters": (_count(url, "&") + F.when(F.contains(url, F.lit("?")), 1).otherwise(0)).cast("double"),
        "hyphens": _count(F.col("host"), "-").cast("double"),
        "fragment": F.when(F.contains(url, F.lit("#")), 1.0).otherwise(0.0),
    })


@dataclass
class Model:
    """Trees as nested tuples (feature, cut, low, high) or leaf values, and the suffix rates."""

    base: float
    trees: list
    last: DataFrame | None
    last_two: DataFrame | None

    def score(self) -> Column:
        """Log odds of being blocked, as one expression over the features."""

        def walk(node) -> Column:
            if isinstance(node, float):
                return F.lit(node)
            name, at, low, high = node
            return F.when(F.col(name) <= at, walk(low)).otherwise(walk(high))

        total = F.lit(self.base)
        for tree in self.trees:
            total = total + walk(tree)
        return total


def _with_rates(rows: DataFrame, last: DataFrame, last_two: DataFrame, rate: float) -> DataFrame:
    """The suffix rates; both tables are aggregates of the bounded sample."""
    rows = rows.join(small(last), "last", "left").join(small(last_two), "last_two", "left")
    return rows.fillna({"last_rate": rate, "last_two_rate": rate})


def _rate(n: Column, y: Column, overall: float) -> Column:
    """Share of blocked URLs among n, y of them blocked, drawn towards the overall share."""
    return (y + PRIOR * overall) / (n + PRIOR)


def _rates(chosen: DataFrame, suffix: str, overall: float) -> tuple[DataFrame, DataFrame]:
    """A suffix's rates: of all labelled URLs, and for each fold of those of the other folds."""
    sums = chosen.groupBy(suffix, "fold").agg(F.count("*").alias("n"), F.sum("y").alias("y"))
    whole = cut(sums.groupBy(suffix).agg(F.sum("n").alias("n"), F.sum("y").alias("y")))
    other = sums.join(whole.select(suffix, F.col("n").alias("all_n"), F.col("y").alias("all_y")), suffix)
    out_of_fold = other.select(suffix, "fold", _rate(F.col("all_n") - F.col("n"), F.col("all_y") - F.col("y"), overall).alias(f"{suffix}_rate"))
    return whole.select(suffix, _rate(F.col("n"), F.col("y"), overall).alias(f"{suffix}_rate")), cut(out_of_fold)


def _best(cells: list, nodes: set[int]) -> dict[int, tuple[int, int]]:
    """The split of each node that gains most: a feature and the last bin on the low side."""
    sums: dict[tuple[int, int], dict[int, tuple[float, float]]] = {}
    for r in cells:
        sums.setdefault((r["node"], r["f"]), {})[r["b"]] = (r["g"], r["h"])
    found: dict[int, tuple[float, int, int]] = {}
    for (node, f), bins in sorted(sums.items()):
        g, h = (sum(x[k] for x in bins.values()) for k in (0, 1))
        low_g = low_h = 0.0
        for b in sorted(bins)[:-1]:
            low_g, low_h = low_g + bins[b][0], low_h + bins[b][1]
            gain = low_g**2 / (low_h + RIDGE) + (g - low_g) ** 2 / (h - low_h + RIDGE) - g**2 / (h + RIDGE)
            gain = round(gain, 9)
            if gain > 1e-6 and gain > found.get(node, (0.0,))[0]:
                found[node] = (gain, f, b)
    return {k: v[1:] for k, v in found.items() if k in nodes}


def fit(rows: DataFrame, fit_urls: int = FIT_URLS) -> Model:
    """Trains on rows of `features` that a rule labels.

    About `fit_urls` of them are used, chosen by a hash of page and URL. Their binned features are
    folded into distinct rows with counts, over which every level of every tree is one
    aggregation; only its cells (nodes x features x bins) reach the driver. Without both labels
    there are no trees, and the base rate decides; without any label URLs are allowed.
    """
    labelled = rows.withColumn("verdict", rule_of(F.col("host"), F.col("path"))[0]).where("verdict IS NOT NULL")
    rate = min(1.0, fit_urls / max(1, labelled.count()))
    # By page and URL, so that a URL of very many pages is sampled like the others.
    chosen = labelled.where(F.pmod(F.xxhash64("page_id", "url"), F.lit(1 << 20)) < rate * (1 << 20))
    chosen = cut(chosen.withColumns({"y": (F.col("verdict") == "block").cast("double"), "fold": F.pmod(F.hash("url"), F.lit(FOLDS))}))
    totals = chosen.agg(F.count("*").alias("n"), F.sum("y").alias("y")).first()
    n, y = totals["n"], totals["y"] or 0.0
    if not n or not 0 < y < n:
        return Model(-1.0 if not y else 1.0, [], None, None)
    overall = y / n
    # A URL's own label is not in the rates it trains on: those come from the other folds.
    (last, last_folds), (last_two, last_two_folds) = (_rates(chosen, c, overall) for c in ("last", "last_two"))
    last, last_two = cut(last), cut(last_two)
    chosen = chosen.join(small(last_folds), ["last", "fold"]).join(small(last_two_folds), ["last_two", "fold"])
    shares = [i / BINS for i in range(1, BINS)]
    quantiles = chosen.agg(*[F.percentile_approx(c, shares, 10_000).alias(c) for c in NUMERIC]).first()
    cuts = [sorted(set(quantiles[c])) for c in NUMERIC]

    def bin_of(name: str, own: list[float]) -> Column:
        return F.size(F.filter(F.array(*[F.lit(float(x)) for x in own]), lambda t: t < F.col(name)))

    bins = F.array(*[bin_of(c, own) for c, own in zip(NUMERIC, cuts)])
    table = cut(chosen.select(bins.alias("bins"), "y").groupBy("bins").agg(F.count("*").alias("n"), F.sum("y").alias("y")).coalesce(4))

    def of_bins(tree) -> Column:
        """The node or value of a tree whose splits are (feature, bin, low, high)."""
        if not isinstance(tree, tuple):
            return F.lit(tree)
        f, b, low, high = tree
        return F.when(F.get("bins", F.lit(f)) <= b, of_bins(low)).otherwise(of_bins(high))

    base = math.log(overall / (1 - overall))
    grown: list = []
    for _ in range(TREES):
        log_odds = F.lit(base)
        for tree in grown:
            log_odds = log_odds + of_bins(tree)
        p = 1 / (1 + F.exp(-log_odds))
        now = table.select("bins", (F.col("y") - F.col("n") * p).alias("g"), (F.col("n") * p * (1 - p)).alias("h"))
        tree, open_ = 1, {1}
        for _ in range(DEPTH):
            cells = now.select(of_bins(tree).alias("node"), "g", "h", F.posexplode("bins").alias("f", "b"))
            splits = _best(cells.groupBy("node", "f", "b").agg(F.sum("g").alias("g"), F.sum("h").alias("h")).collect(), open_)
            tree = _replaced(tree, {k: (f, b, 2 * k, 2 * k + 1) for k, (f, b) in splits.items()})
            open_ = {c for k in splits for c in (2 * k, 2 * k + 1)}
            if not open_:
                break
        sums = now.groupBy(of_bins(tree).alias("node")).agg(F.sum("g").alias("g"), F.sum("h").alias("h")).collect()
        grown.append(_replaced(tree, {r["node"]: round(STEP * r["g"] / (r["h"] + RIDGE), 9) for r in sums}))

    def of_features(tree):
        if not isinstance(tree, tuple):
            return float(tree)
        f, b, low, high = tree
        return (NUMERIC[f], float(cuts[f][b]) if b < len(cuts[f]) else float("inf"), of_features(low), of_features(high))

    return Model(base, [of_features(t) for t in grown], last, last_two)


def _replaced(tree, new: dict):
    if isinstance(tree, tuple):
        return (*tree[:2], _replaced(tree[2], new), _replaced(tree[3], new))
    return new.get(tree, tree)


def judge(pages: DataFrame) -> DataFrame:
    """page_id, host, path, rule, verdict and score of every page.

    A rule decides where one fits; elsewhere the trees do (block if the log odds are positive). A
    null URL, or one without a host, has empty host and path and is judged by its features too.
    Pages are judged one by one, so repeated rows agree.
    """
    rows = features(pages.select("page_id", "url"))
    model = fit(rows)
    if model.last is not None:
        rows = _with_rates(rows, model.last, model.last_two, 1 / (1 + math.exp(-model.base)))
    verdict, rule = rule_of(F.col("host"), F.col("path"))
    rows = rows.withColumn("score", model.score())
    learned = F.when(F.col("score") > 0, "block").otherwise("allow")
    return rows.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(verdict, learned).alias("verdict"), "score")
