"""DuckDB SQL that recomputes the queries' results from the base tables by gaps and islands.

Nothing here reads an index or calls the engine's formulas: layouts, capacities, the trade-off and
zipf shares are written anew. The pieces are common table expressions that are put together.
"""

from __future__ import annotations

from fractions import Fraction

from flexseg.functions.params import BASELINES, Scheme
from flexseg.sources.tables import LINEITEM_KEY, MULTIPLIERS, PRIME

#: Fixed values. Segments that a fill block can count, by codec and segment length.
CAPACITY = {
    "wah": {7: 63, 14: 8191, 21: 1048575, 28: 134217727, 15: 16383, 30: 536870911, 60: 576460752303423487, 31: 1073741823, 63: 4611686018427387903},
    "plwah": {15: 1023, 30: 16777215, 60: 9007199254740991, 31: 33554431},
    "ewah": {15: 127, 30: 16383, 60: 536870911, 32: 32767, 64: 2147483647},
}
#: Literal blocks that a marker can announce.
FOLLOWING = {15: 127, 30: 32767, 60: 1073741823, 32: 65535, 64: 4294967295}
#: Blocks of a word of the framework, by segment length.
PER_WORD = {15: 4, 30: 2, 60: 1}


def zipf_thresholds(n: int, f: int, scale: int) -> list[int]:
    """Where in [0, scale] the k-th of n shares ends that fall as 1 / k^f, in exact fractions for few."""
    weights = [Fraction(1, k**f) if n <= 100 else 1 / k**f for k in range(1, n + 1)]
    total, ends, so_far = sum(weights), [], 0
    for x in weights[:-1]:
        so_far += x
        ends.append(round(scale * so_far / total))
    return [*ends, scale]


def uniform(i: int) -> str:
    columns = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity::BIGINT")
    return "((" + " + ".join(f"{c} * {m}" for c, m in zip(columns, MULTIPLIERS[i])) + f") % {PRIME})"


def zipf_case(u: str, n: int, f: float) -> str:
    steps = zipf_thresholds(n, f, PRIME)[:-1]
    return "CASE " + " ".join(f"WHEN {u} < {t} THEN {k}" for k, t in enumerate(steps)) + f" ELSE {n - 1} END"


_PLAIN = ("floor((l_quantity - 1) / 2)::INT", "(l_suppkey % 25)::INT", "(l_partkey % 25)::INT", "(date_diff('day', DATE '1995-01-01', l_shipdate::DATE) % 25)::INT")
_WIDE = {
    "returnflag": "l_returnflag", "linestatus": "l_linestatus", "linenumber": "l_linenumber", "discount": "round(l_discount * 100)::INT", "tax": "round(l_tax * 100)::INT",
    "quantity": "l_quantity", "price": "l_extendedprice", "shipped": "date_diff('day', DATE '1992-01-01', l_shipdate::DATE)", "orderstatus": "o_orderstatus",
    "priority": "o_orderpriority", "total": "o_totalprice", "brand": "p_brand", "type": "p_type", "size": "p_size", "segment": "c_mktsegment", "nation": "c_nationkey",
}
_SCIENCE = {
    "hour": "hour(ts)::INT", "day": "date_diff('day', DATE '1992-01-01', ts::DATE)", "user": "user_id", "kind": "event_type", "value": "value",
    "width": "least(floor(value / 20), 24)::INT", "k": "(props::JSON ->> '$.k')::INT",
}
#: Attributes binned by least squares, and those with a code for each value.
SQUARES = {"r_wide": ("quantity", "price", "shipped", "total", "size"), "r_sci": ("day", "user", "value", "k")}
VALUES = {"r_wide": ("returnflag", "linestatus", "orderstatus", "priority", "brand", "type", "segment"), "r_sci": ("kind",)}
#: Bins that attributes can have where it is not 25.
BINS = {"r_wide": {"returnflag": 3, "linestatus": 2, "linenumber": 8, "discount": 11, "tax": 9, "orderstatus": 3, "priority": 5, "type": 6, "segment": 5}, "r_sci": {"hour": 24, "kind": 5}}
LLOYD, CELLS = 20, 10_000
_FROM_WIDE = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey"


def attributes(name: str) -> tuple[dict[str, str], str, tuple[str, ...]]:
    """SQL of a set's attributes, its source, and its unique order."""
    if name == "r_wide":
        return _WIDE, _FROM_WIDE, LINEITEM_KEY
    if name == "r_sci":
        return _SCIENCE, "events", ("event_id",)
    exprs = {
        "u4": _PLAIN,
        "u4h": tuple(f"({uniform(i)} * 25 // {PRIME})::INT" for i in range(4)),
        "z1": tuple(zipf_case(uniform(i), 25, 1) for i in range(4)),
        "z2": tuple(zipf_case(uniform(i), 25, 2) for i in range(4)),
    }[name]
    return {f"a{i + 1}": e for i, e in enumerate(exprs)}, "lineitem", LINEITEM_KEY


def squares(a: str, source: str, k: int = 25, iters: int = LLOYD) -> str:
    """`ls_<a>`: the list `c_<a>` of cut points of column `a` by least squares, from a histogram of CELLS cells."""
    parts = [
        f"cell_{a} AS MATERIALIZED (SELECT avg(v) AS x, count(*) AS n FROM (SELECT {a}::DOUBLE AS v FROM {source} WHERE {a} IS NOT NULL), "
        f"(SELECT min({a})::DOUBLE AS lo, max({a})::DOUBLE AS hi FROM {source}) GROUP BY CASE WHEN hi > lo THEN least(floor((v - lo) / (hi - lo) * {CELLS}), {CELLS - 1}) ELSE 0 END)",
        f"upto_{a} AS MATERIALIZED (SELECT x, sum(n) OVER (ORDER BY x) AS c, sum(n) OVER () AS t, least({k}, count(*) OVER ()) AS k FROM cell_{a})",
        f"at_{a}_0 AS MATERIALIZED (SELECT j, min(x) AS m FROM range({k}) r(j), upto_{a} WHERE j < k AND c * 2 * k >= (2 * j + 1) * t GROUP BY j)",
    ]
    cuts = lambda i: f"(SELECT coalesce(list((m + nx) / 2 ORDER BY j) FILTER (nx IS NOT NULL), []) AS c FROM (SELECT j, m, lead(m) OVER (ORDER BY j) AS nx FROM at_{a}_{i}))"
    for i in range(iters):
        parts.append(
            f"at_{a}_{i + 1} AS MATERIALIZED (SELECT row_number() OVER (ORDER BY coalesce(y.m, p.m)) - 1 AS j, coalesce(y.m, p.m) AS m FROM at_{a}_{i} p LEFT JOIN "
            f"(SELECT own, sum(n * x) / sum(n) AS m FROM (SELECT x, n, len(list_filter(c, lambda t: t <= x)) AS own FROM cell_{a}, {cuts(i)}) GROUP BY own) y ON y.own = p.j)"
        )
    return ",\n".join([*parts, f"ls_{a} AS MATERIALIZED (SELECT c AS c_{a} FROM {cuts(iters)})"])


def binned(name: str, order: str, extra: str = "") -> str:
    attrs, source, key = attributes(name)
    gray = [f"{a} {'DESC' if i % 2 == 0 else 'ASC'}" for i, a in enumerate(attrs)] if order == "gray" else []
    exprs = ", ".join(f"{e} AS {a}" for a, e in attrs.items())
    ctes = f"src AS (SELECT {exprs}, {', '.join(key)}{extra} FROM {source})"
    fitted, valued = SQUARES.get(name, ()), VALUES.get(name, ())
    if fitted or valued:
        ctes = ctes.replace("src AS (", "raw AS MATERIALIZED (", 1)
        ctes += "".join(f",\n{squares(a, 'raw')}" for a in fitted) + "".join(f",\nvals_{a} AS MATERIALIZED (SELECT list(DISTINCT {a} ORDER BY {a}) AS v_{a} FROM raw)" for a in valued)
        new = [f"len(list_filter(c_{a}, lambda t: t <= {a}))::INT AS {a}" for a in fitted] + [f"(list_position(v_{a}, {a}) - 1)::INT AS {a}" for a in valued]
        ctes += f",\nsrc AS (SELECT * REPLACE ({', '.join(new)}) FROM (SELECT raw.* FROM raw), {', '.join([*(f'ls_{a}' for a in fitted), *(f'vals_{a}' for a in valued)])})"
    return f"""{ctes},
binned AS (SELECT *, row_number() OVER (ORDER BY {', '.join([*gray, *key])}) - 1 AS rid FROM src)"""


def long(name: str, order: str) -> str:
    attrs = attributes(name)[0]
    parts = " UNION ALL ".join(f"SELECT '{a}' AS attr, {a} AS bin, rid FROM binned" for a in attrs)
    return f"{binned(name, order)},\nlong AS ({parts}),\ntotal AS (SELECT count(*) AS n FROM binned)"


def runs_at(s: int, source: str = "long", tag: str = "") -> str:
    """Non-zero segments of length s with their gaps and islands."""
    t = tag
    return f"""seg{t} AS (SELECT attr, bin, rid // {s} AS g, count(*) AS c FROM {source} GROUP BY ALL),
near{t} AS (SELECT *, c = {s} AS f, g - coalesce(lag(g) OVER w, -1) - 1 AS gap, coalesce(lag(c = {s}) OVER w, false) AS pf, lag(g) OVER w IS NULL AS head,
  coalesce(lead(g) OVER w, (SELECT (n + {s - 1}) // {s} FROM total)) - g - 1 AS gap2, coalesce(lead(c = {s}) OVER w, false) AS nf
  FROM seg{t} WINDOW w AS (PARTITION BY attr, bin ORDER BY g)),
island{t} AS (SELECT *, sum(CASE WHEN gap > 0 OR head OR f <> pf THEN 1 ELSE 0 END) OVER (PARTITION BY attr, bin ORDER BY g) AS isl FROM near{t}),
run{t} AS (SELECT attr, bin, isl, f, count(*) AS len, sum(gap) AS gap, min(g) AS a, max(g) AS z, sum(c) AS set_,
  count(*) FILTER (NOT f AND ((gap > 0 AND c = 1) OR (gap = 0 AND pf AND c = {s - 1}))) AS ja,
  count(*) FILTER (NOT f AND ((gap2 > 0 AND c = 1) OR (gap2 = 0 AND nf AND c = {s - 1}))) AS jb
  FROM island{t} GROUP BY ALL),
tailed{t} AS (SELECT *, (SELECT (n + {s - 1}) // {s} FROM total) - 1 - max(z) OVER (PARTITION BY attr, bin) AS tail FROM run{t})"""


def _fills(s: int, codec: str) -> str:
    cap = CAPACITY[codec][s]
    up = lambda x: f"(({x} + {cap - 1}) // {cap})"
    return f"sum({up('gap')} + CASE WHEN f THEN {up('len')} ELSE len END) + {up('any_value(tail)')}"


def blocks_expr(scheme: Scheme) -> str:
    s, codec = scheme.s, scheme.codec.removesuffix("_full")
    if codec == "ewah":
        most = FOLLOWING[s]
        return _fills(s, "ewah") + f" + sum(CASE WHEN f THEN 0 ELSE (len + {most - 1}) // {most} - CASE WHEN a > 0 THEN 1 ELSE 0 END END)"
    if codec in ("plwah", "concise"):
        return _fills(s, "plwah") + (" - sum(ja)" if codec == "plwah" else " - sum(jb)")
    return _fills(s, "wah")


def bits_expr(scheme: Scheme, blocks: str = "blocks") -> str:
    if scheme.codec == "vlc":
        return f"({blocks} * {scheme.s + 1} + {scheme.w - 1}) // {scheme.w} * {scheme.w}"
    each = PER_WORD[scheme.s] if (scheme.w, scheme.b) == (64, 16) else 1
    return f"({blocks} + {each - 1}) // {each} * {scheme.w}"


def flex(s: int) -> Scheme:
    return Scheme(f"flex{s}", "wah", s, 64, 16)


FLEX = [flex(15), flex(30), flex(60)]


def sizes(schemes: list[Scheme], suffix: str = "") -> str:
    """`sized`: attr, bin, scheme, s, blocks, bits, after `long` and `total`."""
    parts, selects = [], []
    for s in sorted({x.s for x in schemes}):
        parts.append(runs_at(s, f"long{suffix}", f"{suffix}_{s}"))
    for x in schemes:
        selects.append(
            f"SELECT attr, bin, '{x.name}' AS scheme, {x.s} AS s, blocks::BIGINT AS blocks, ({bits_expr(x)})::BIGINT AS bits FROM "
            f"(SELECT attr, bin, {blocks_expr(x)} AS blocks FROM tailed{suffix}_{x.s} GROUP BY attr, bin)"
        )
    return ",\n".join(parts) + f",\nsized{suffix} AS (" + "\nUNION ALL ".join(selects) + ")"


def chosen(lam: float, suffix: str = "") -> str:
    """`picked`: attr, bin, s_c, s and bits under the trade-off, from `sized` of FLEX."""
    s = suffix
    return f"""best{s} AS (SELECT attr, bin, min(bits) AS bits_c, max(s) FILTER (bits = low) AS s_c FROM
  (SELECT *, min(bits) OVER (PARTITION BY attr, bin) AS low FROM sized{s} WHERE scheme LIKE 'flex%') GROUP BY attr, bin),
offer{s} AS (SELECT z.attr, z.bin, z.s, z.bits, b.s_c, b.bits_c, row_number() OVER (PARTITION BY z.attr, z.bin ORDER BY z.s) - 1 AS i
  FROM sized{s} z JOIN best{s} b ON z.attr = b.attr AND z.bin = b.bin AND z.s >= b.s_c WHERE z.scheme LIKE 'flex%'),
picked{s} AS (SELECT attr, bin, s_c, max(s) AS s, arg_max(bits, s) AS bits FROM offer{s}
  WHERE i = 0 OR bits_c * (power(1 + {lam}::DOUBLE, 1 + i + {lam}::DOUBLE) / (i + 1)) >= bits GROUP BY attr, bin, s_c)"""


def work(attrs: tuple[str, ...] = ("a1", "a2", "a3", "a4"), bins: tuple[int, ...] | None = None) -> str:
    """`work`: 500 pairs of vectors of different attributes."""
    a, counts = len(attrs), list(bins or (25,) * len(attrs))
    first, second = f"((q * 7919 + 13) % {a})", f"(((q * 7919 + 13) % {a} + 1 + (q * 104729) % {a - 1}) % {a})"
    return f"""work AS (SELECT q::INT AS qid, ({list(attrs)})[{first} + 1] AS a_attr, ((q * 15485863 + 7) % ({counts})[{first} + 1])::INT AS a_bin,
  ({list(attrs)})[{second} + 1] AS b_attr, ((q * 32452843 + 11) % ({counts})[{second} + 1])::INT AS b_bin FROM range(500) t(q))"""


def set_work(name: str) -> str:
    attrs = tuple(attributes(name)[0])
    return work(attrs, tuple(BINS.get(name, {}).get(a, 25) for a in attrs))


WORK = work()

#: Rows of each pair of bins, by operation.
HITS = {
    "and": "count(*) FILTER (x AND y)", "or": "count(*) FILTER (x OR y)", "xor": "count(*) FILTER (x <> y)",
    "andnot": "count(*) FILTER (x AND NOT y)", "nand": "count(*) FILTER (NOT (x AND y))", "nor": "count(*) FILTER (NOT (x OR y))",
    "xnor": "count(*) FILTER (x = y)",
}


def pair_counts(name: str, op: str) -> str:
    pick = lambda side: "CASE " + " ".join(f"WHEN {side}_attr = '{a}' THEN {a} = {side}_bin" for a in attributes(name)[0]) + " END"
    return f"""WITH {binned(name, 'gray')}, {WORK}
SELECT qid, a_attr, a_bin, b_attr, b_bin, {HITS[op]} AS n_hit FROM (SELECT work.*, {pick('a')} AS x, {pick('b')} AS y FROM work, binned)
GROUP BY qid, a_attr, a_bin, b_attr, b_bin"""


def blocks(name: str, order: str, s: int, attr: str) -> str:
    """Run streams of one attribute's vectors as rows."""
    return f"""WITH {binned(name, order)}, total AS (SELECT count(*) AS n FROM binned),
long AS (SELECT '{attr}' AS attr, {attr} AS bin, rid FROM binned), {runs_at(s)},
lits AS (SELECT attr, bin, rid // {s} AS g, bit_or(1::BIGINT << ({s - 1} - (rid % {s}))::INT) AS v, count(*) AS c FROM long GROUP BY ALL),
pieces AS (
  SELECT attr, bin, a - gap AS first_seg, 0 AS kind, 0::BIGINT AS value, gap AS n_segs FROM run WHERE gap > 0
  UNION ALL SELECT attr, bin, g, 2, v, 1 FROM lits WHERE c < {s}
  UNION ALL SELECT attr, bin, a, 1, 0, len FROM run WHERE f
  UNION ALL SELECT attr, bin, max(z) + 1, 0, 0, any_value(tail) FROM tailed WHERE tail > 0 GROUP BY attr, bin)
SELECT attr, bin::INT AS bin, 0::BIGINT AS chunk, (row_number() OVER (PARTITION BY attr, bin ORDER BY first_seg) - 1)::INT AS pos,
  kind::INT AS kind, value, n_segs::BIGINT AS n_segs FROM pieces"""


def ends(s: int, tag: str) -> str:
    """`ends_<tag>`: where the runs of every vector end, in segments of length s."""
    return f"""ends{tag} AS (
  SELECT attr, bin, a AS e FROM run{tag} WHERE gap > 0
  UNION ALL SELECT attr, bin, g + 1 FROM near{tag} WHERE NOT f
  UNION ALL SELECT attr, bin, z + 1 FROM run{tag} WHERE f
  UNION ALL SELECT DISTINCT attr, bin, (n + {s - 1}) // {s} FROM run{tag}, total)"""


def iterations(tag: str) -> str:
    """Iterations of every AND of `work` both of whose vectors have rows, at the length of `tag`."""
    return f"""steps{tag} AS (SELECT qid, count(DISTINCT e) AS iterations FROM (
  SELECT qid, e, 1 AS side FROM work JOIN ends{tag} ON attr = a_attr AND bin = a_bin
  UNION ALL SELECT qid, e, 2 FROM work JOIN ends{tag} ON attr = b_attr AND bin = b_bin) GROUP BY qid HAVING count(DISTINCT side) = 2)"""


__all__ = [x for x in globals() if not x.startswith("_")] + ["BASELINES"]
