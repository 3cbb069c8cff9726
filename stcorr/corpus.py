"""The corpus of 27 logical space-time tables over the given star schema, and the planted causal fixture."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stcorr.model import DatasetSpec

C9 = ("ord_pri1", "ord_pri2", "ord_pri3", "ord_pri4", "ord_pri5", "ord_staF", "ord_staO", "ord_staP", "ev_click")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bases(spark: SparkSession, sf_dir: str) -> list[tuple[DataFrame, tuple[str, ...]]]:
    """Base rows by group: (ds, day, nation, measures...), each with its measures; a table without time has a null day."""
    read = lambda n: load(spark, sf_dir, n)
    orders, lineitem, events = read("orders"), read("lineitem"), read("events")
    customer, supplier = read("customer"), read("supplier")
    cust = customer.select("c_custkey", F.col("c_nationkey").alias("nation"))
    supp = supplier.select("s_suppkey", F.col("s_nationkey").alias("nation"))
    placed = orders.select("o_orderkey", "o_custkey", F.col("o_orderdate").cast("date").alias("day"), "o_totalprice", "o_orderpriority", "o_orderstatus").join(cust, F.col("o_custkey") == F.col("c_custkey"))
    day = lambda c: F.col(c).cast("date").alias("day")
    slices = lambda df, first, second: df.select(F.explode(F.array(first, second)).alias("ds"), "day", "nation", "o_totalprice")
    by_order = slices(placed, F.concat(F.lit("ord_pri"), F.substring("o_orderpriority", 1, 1)), F.concat(F.lit("ord_sta"), F.col("o_orderstatus")))
    ship = lineitem.select(F.concat(F.lit("ship_"), "l_returnflag", "l_linestatus").alias("ds"), day("l_shipdate"), "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax").join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    book = lineitem.select("l_orderkey", "l_linestatus", "l_quantity", "l_extendedprice").join(placed.select("o_orderkey", "day", "nation"), F.col("l_orderkey") == F.col("o_orderkey"))
    book = book.select(F.concat(F.lit("book_"), "l_linestatus").alias("ds"), "day", "nation", "l_quantity", "l_extendedprice")
    ev = events.select(F.concat(F.lit("ev_"), "event_type").alias("ds"), day("ts"), "user_id", "value", F.get_json_object("props", "$.k").cast("double").alias("k")).join(cust, F.col("user_id") == F.col("c_custkey"))
    none = F.lit(None).cast("date").alias("day")
    seg = customer.select(F.concat(F.lit("cust_"), "c_mktsegment").alias("ds"), none, F.col("c_nationkey").alias("nation"), "c_acctbal")
    sup = supplier.select(F.lit("supp").alias("ds"), none, F.col("s_nationkey").alias("nation"), "s_acctbal")
    return [
        (by_order, ("o_totalprice",)),
        (ship, ("l_quantity", "l_extendedprice", "l_discount", "l_tax")),
        (book, ("l_quantity", "l_extendedprice")),
        (ev, ("value", "k")),
        (seg, ("c_acctbal",)),
        (sup, ("s_acctbal",)),
    ]


#: The base table of each group of ``bases``, and its key attributes.
_GROUPS = (("orders", ("o_orderdate",)), ("lineitem", ("l_shipdate",)), ("lineitem", ("o_orderdate",)), ("events", ("ts",)), ("customer", ()), ("supplier", ()))


def corpus_specs(spark: SparkSession, sf_dir: str) -> list[DatasetSpec]:
    """All logical tables of a corpus with the base they are slices of; one name per table reaches the driver."""
    out = []
    for (rows, measures), (base, temporal) in zip(bases(spark, sf_dir), _GROUPS, strict=True):
        out += [DatasetSpec(r["ds"], base, temporal, ("nation",), measures) for r in rows.select("ds").distinct().orderBy("ds").collect()]
    return out


def noise(unit: str, salt: str):
    """Uniform noise of mean 0 and variance 1 from a hash of unit and salt, the same in any engine."""
    return (F.conv(F.substring(F.md5(F.concat(F.col(unit), F.lit("#" + salt))), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0) - F.lit(0.5)) * F.sqrt(F.lit(12.0))


def planted(spark: SparkSession, sf_dir: str, drop: bool = True) -> DataFrame:
    """A structural chain over the month and nation units of orders: x0 to x1 and x2, both to x3, and y alone.

    Rows (unit, ds, var, v): each variable in a table of its own, a tenth of its units left out by hash.
    """
    o = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(load(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    units = o.select(F.concat_ws("|", F.date_format("o_orderdate", "yyyy-MM"), "n_name").alias("unit")).distinct()
    wide = units.select("unit", noise("unit", "x0").alias("x0"), noise("unit", "y").alias("y"), *[noise("unit", f"e{i}").alias(f"e{i}") for i in (1, 2, 3)])
    wide = wide.withColumn("x1", 0.8 * F.col("x0") + 0.6 * F.col("e1")).withColumn("x2", -0.6 * F.col("x0") + 0.8 * F.col("e2"))
    wide = wide.withColumn("x3", 0.5 * F.col("x1") - 0.5 * F.col("x2") + 0.5 * F.col("e3"))
    rows = wide.select("unit", F.explode(F.array(*[F.struct(F.lit(v).alias("var"), F.col(v).alias("v")) for v in ("x0", "x1", "x2", "x3", "y")])).alias("s")).select("unit", "s.*")
    if drop:
        gone = F.conv(F.substring(F.md5(F.concat(F.col("unit"), F.lit("#drop#"), F.col("var"))), 1, 4), 16, 10).cast("int") < 6554
        rows = rows.where(~gone)
    return rows.select("unit", F.concat(F.lit("pl_"), "var").alias("ds"), "var", "v")
