"""Base tables, other formats, the synthetic generator, and the experiments' attribute sets."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from flexseg.operators import binning

#: The prime below which the portable uniform integers lie.
PRIME = 1_000_003
#: Multipliers of orderkey, linenumber, partkey, suppkey and quantity for u_1 to u_4: fixed values.
MULTIPLIERS = (
    (7919, 104729, 1299709, 15485863, 982451653),
    (6700417, 15487469, 32452843, 49979687, 982451655),
    (86028121, 7368787, 2750159, 611953, 982451657),
    (1299827, 3145739, 6291469, 12582917, 982451659),
)
#: Moduli and offsets of the generator over a range of row numbers: fixed values.
RANGE_MODULI, RANGE_OFFSETS = (999983, 999979, 999961, 999959), (7919, 104729, 15485863, 49979687)
#: A unique order of lineitem rows.
LINEITEM_KEY = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_shipdate")


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """One Parquet table, only the named columns."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_any(spark: SparkSession, path: str, fmt: str, schema: StructType | str | None = None, **options) -> DataFrame:
    """A base table in another format (csv, json, orc, text, parquet), without schema inference."""
    reader = spark.read.format(fmt).options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    elif fmt in ("csv", "json"):
        raise ValueError(f"{fmt} needs a schema: inferring it would read the data twice")
    return reader.load(path)


def lineitem_uniform(i: int) -> Column:
    """u_i in [0, PRIME) of a lineitem row, by integer arithmetic that any SQL engine repeats."""
    columns = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    total = sum((F.col(c).cast("long") * F.lit(m).cast("long") for c, m in zip(columns, MULTIPLIERS[i])), F.lit(0).cast("long"))
    return F.pmod(total, F.lit(PRIME))


def range_uniform(i: int, rid: str = "id") -> Column:
    r, m, c = F.col(rid), RANGE_MODULI[i], RANGE_OFFSETS[i]
    high = F.floor(r / F.lit(m - 1000 * i)).cast("long")
    return F.pmod(F.pmod(r, F.lit(m)) * F.pmod(r + c, F.lit(PRIME)) + high * c, F.lit(PRIME))


def synthetic(spark: SparkSession, n: int, bins: int = 25, attrs: int = 4, zipf: float = 0.0) -> DataFrame:
    """n rows with `rid` and a1, a2, ... of a uniform (zipf=0) or zipf distribution."""
    base = spark.range(n)
    pick = (lambda u: binning.bin_zipf(u, bins, zipf, PRIME)) if zipf else (lambda u: binning.bin_uniform(u, bins, PRIME))
    return base.select(F.col("id").alias("rid"), *[pick(range_uniform(i)).alias(f"a{i + 1}") for i in range(attrs)])


@dataclass(frozen=True)
class AttributeSet:
    """A relation to index: where its rows come from, its attributes' bins, a unique row order.

    An attribute that is in `fitted` is a value yet, to be binned that way; `bins` tells how many
    bins each attribute can have, for drawing queries. `slices` gives the same rows as `rows` in
    parts whose joins are bounded.
    """

    name: str
    rows: Callable[[SparkSession, str], DataFrame]
    attrs: dict[str, Callable[[], Column]]
    key: tuple[str, ...]
    fitted: dict[str, str] = field(default_factory=dict)
    bins: dict[str, int] = field(default_factory=dict)
    slices: Callable[[SparkSession, str], list[DataFrame]] | None = None

    def count(self, attr: str) -> int:
        return self.bins.get(attr, 25)


def _lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "lineitem")


#: Rows of lineitem that are joined at a time.
SLICE_ROWS = 6_000_000


def _wide(spark: SparkSession, sf_dir: str, k: int = 0, n: int = 1) -> DataFrame:
    """lineitem with its order, part and customer, or the k-th of n slices by order."""
    t = lambda name: read_table(spark, sf_dir, name)
    own = lambda df, key: df.where(F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(n)) == k) if n > 1 else df
    # Orders meet customers first: only two joins shuffle lineitem.
    orders = own(t("orders"), "o_orderkey").join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
    rows = own(t("lineitem"), "l_orderkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return rows.join(t("part"), F.col("l_partkey") == F.col("p_partkey"))


def _wide_slices(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    n = max(1, -(-read_table(spark, sf_dir, "lineitem").count() // SLICE_ROWS))
    return [_wide(spark, sf_dir, k, n) for k in range(n)]


def attribute_sets() -> dict[str, AttributeSet]:
    u = {f"a{i + 1}": i for i in range(4)}
    zipf = lambda f: {a: (lambda i=i: binning.bin_zipf(lineitem_uniform(i), 25, f, PRIME)) for a, i in u.items()}
    plain = {
        "a1": lambda: F.floor((F.col("l_quantity") - 1) / 2).cast("int"),
        "a2": lambda: F.pmod("l_suppkey", F.lit(25)).cast("int"),
        "a3": lambda: F.pmod("l_partkey", F.lit(25)).cast("int"),
        "a4": lambda: F.pmod(F.datediff("l_shipdate", F.lit("1995-01-01")), F.lit(25)).cast("int"),
    }
    day = lambda c: F.datediff(c, F.lit("1992-01-01")).cast("double")
    wide = {
        "returnflag": lambda: F.col("l_returnflag"),
        "linestatus": lambda: F.col("l_linestatus"),
        "linenumber": lambda: F.col("l_linenumber").cast("int"),
        "discount": lambda: F.round(F.col("l_discount") * 100).cast("int"),
        "tax": lambda: F.round(F.col("l_tax") * 100).cast("int"),
        "quantity": lambda: F.col("l_quantity"),
        "price": lambda: F.col("l_extendedprice"),
        "shipped": lambda: day("l_shipdate"),
        "orderstatus": lambda: F.col("o_orderstatus"),
        "priority": lambda: F.col("o_orderpriority"),
        "total": lambda: F.col("o_totalprice"),
        "brand": lambda: F.col("p_brand"),
        "type": lambda: F.col("p_type"),
        "size": lambda: F.col("p_size").cast("double"),
        "segment": lambda: F.col("c_mktsegment"),
        "nation": lambda: F.col("c_nationkey").cast("int"),
    }
    wide_fitted = {x: "values" for x in ("returnflag", "linestatus", "orderstatus", "priority", "brand", "type", "segment")}
    wide_fitted |= {x: "squares" for x in ("quantity", "price", "shipped", "total", "size")}
    wide_bins = {"returnflag": 3, "linestatus": 2, "linenumber": 8, "discount": 11, "tax": 9, "orderstatus": 3, "priority": 5, "type": 6, "segment": 5}
    science = {
        "hour": lambda: F.hour("ts").cast("int"),
        "day": lambda: day("ts"),
        "user": lambda: F.col("user_id").cast("double"),
        "kind": lambda: F.col("event_type"),
        "value": lambda: F.col("value"),
        "width": lambda: F.least(F.floor(F.col("value") / 20), F.lit(24)).cast("int"),
        "k": lambda: F.get_json_object("props", "$.k").cast("double"),
    }
    science_fitted = {"kind": "values"} | {x: "squares" for x in ("day", "user", "value", "k")}
    sets = [
        AttributeSet("u4", _lineitem, plain, LINEITEM_KEY),
        AttributeSet("u4h", _lineitem, {a: (lambda i=i: binning.bin_uniform(lineitem_uniform(i), 25, PRIME)) for a, i in u.items()}, LINEITEM_KEY),
        AttributeSet("z1", _lineitem, zipf(1), LINEITEM_KEY),
        AttributeSet("z2", _lineitem, zipf(2), LINEITEM_KEY),
        AttributeSet("r_wide", _wide, wide, LINEITEM_KEY, wide_fitted, wide_bins, _wide_slices),
        AttributeSet("r_sci", lambda s, d: read_table(s, d, "events"), science, ("event_id",), science_fitted, {"hour": 24, "kind": 5}),
    ]
    return {x.name: x for x in sets}
