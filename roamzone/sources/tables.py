"""Readers with explicit schemas, and object sets and query positions derived from the given tables.

Locations are cubes of shifted keys modulo two primes (both 2 mod 3, so cubing permutes the residues),
scaled to the universe; the same integer arithmetic runs in any engine.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from roamzone.schemas import TABLES

UNIVERSE = 5000.0
#: Shift and modulus of each axis.
AXES = ((271828, 999983), (314159, 999959))


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")


def axis(key: Column, k: int) -> Column:
    shift, prime = AXES[k]
    u = (key + F.lit(shift)) % F.lit(prime)
    return ((u * u) % F.lit(prime)) * u % F.lit(prime) * F.lit(UNIVERSE) / F.lit(prime)


def located(df: DataFrame, key: Column) -> DataFrame:
    return df.withColumns({"x": axis(key, 0), "y": axis(key, 1)})


def objects(df: DataFrame, key: Column, statics: list[Column], category: Column) -> DataFrame:
    """OBJECT rows. Rows with a null or NaN coordinate or static are left out (see ``rejected``)."""
    out = df.select(key.cast("long").alias("oid"), axis(key.cast("long"), 0).alias("x"), axis(key.cast("long"), 1).alias("y"), F.array(*[s.cast("double") for s in statics]).alias("a"), category.cast("string").alias("category"))
    return clean(out)


def bad_value() -> Column:
    values = F.concat(F.array("x", "y"), F.col("a"))
    return F.exists(values, lambda v: v.isNull() | F.isnan(v)) | F.col("a").isNull()


def clean(objs: DataFrame) -> DataFrame:
    return objs.where(~F.coalesce(bad_value(), F.lit(True)))


def rejected(objs: DataFrame) -> DataFrame:
    return objs.agg(F.count_if(F.coalesce(bad_value(), F.lit(True))).alias("rejected"), F.count("*").alias("rows"))


def part_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read(spark, sf_dir, "part")
    return objects(p, F.col("p_partkey"), [F.col("p_size") / F.lit(50.0), (F.col("p_retailprice") - 900) / F.lit(100.0)], F.col("p_type"))


LINE_STATICS = (("l_extendedprice", 105000.0), ("l_quantity", 50.0), ("l_discount", 0.1), ("l_tax", 0.08))


def line_oid() -> Column:
    return ((F.col("l_orderkey") * 8 + F.col("l_linenumber")) * 20011 + F.col("l_partkey")) * 1009 + F.col("l_suppkey")


def line_objects(spark: SparkSession, sf_dir: str, d: int = 2) -> DataFrame:
    return objects(read(spark, sf_dir, "lineitem"), line_oid(), [F.col(c) / F.lit(s) for c, s in LINE_STATICS[:d]], F.col("l_returnflag"))


def account_objects(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """Suppliers or customers with one static; the category is the region's name."""
    p = table[0]
    nation = read(spark, sf_dir, "nation").join(F.broadcast(read(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 rows
    df = read(spark, sf_dir, table).join(F.broadcast(nation), F.col(f"{p}_nationkey") == F.col("n_nationkey"))
    return objects(df, F.col("s_suppkey" if p == "s" else "c_custkey"), [(F.col(f"{p}_acctbal") + 1000) / F.lit(11000.0)], F.col("r_name"))


def order_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    days = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")) / F.lit(2500.0)
    return objects(read(spark, sf_dir, "orders"), F.col("o_orderkey"), [F.col("o_totalprice") / F.lit(500000.0), days], F.col("o_orderpriority"))


def embedding_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """n-dimensional locations: oid, loc (three axes), a (three statics), category."""
    e = F.transform("embedding", lambda v: v.cast("double"))
    return read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("oid"), F.slice(e, 1, 3).alias("loc"), F.transform(F.slice(e, 4, 3), lambda v: F.greatest(v + F.lit(0.6), F.lit(0.0))).alias("a"), F.col("label").cast("string").alias("category"))


def hashed_uniform(key: Column, salt: int) -> Column:
    """A value in [0, 1) from integer arithmetic alone."""
    k = (key + F.lit(salt * 7919)) % F.lit(999983)
    return (k * k % F.lit(999983) * k % F.lit(999983)) / F.lit(999983.0)


def distributed_objects(base: DataFrame, kind: str, d: int = 2) -> DataFrame:
    """Statics redrawn from key hashes: unif, norm (mean of four), corr or anti."""
    u = lambda i: hashed_uniform(F.col("oid"), i)
    if kind == "unif":
        statics = [u(i) for i in range(1, d + 1)]
    elif kind == "norm":
        statics = [(u(4 * i + 1) + u(4 * i + 2) + u(4 * i + 3) + u(4 * i + 4)) / 4 for i in range(d)]
    elif kind in ("corr", "anti"):
        statics = [0.9 * (1 - u(1) if kind == "anti" and i % 2 else u(1)) + 0.1 * u(i + 2) for i in range(d)]
    else:
        raise ValueError(f"unknown distribution {kind}")
    return base.withColumn("a", F.array(*statics))


def fixed_queries(spark: SparkSession, places: tuple[float, ...] = (1250.0, 2500.0, 3750.0)) -> DataFrame:
    """Query positions on a lattice: qid, x, y."""
    n = len(places)
    at = F.array(*map(F.lit, places))
    return spark.range(n * n).select(F.col("id").alias("qid"), F.get(at, (F.col("id") / n).cast("int")).alias("x"), F.get(at, (F.col("id") % n).cast("int")).alias("y"))


def probes(queries: DataFrame, side: int = 5, reach: float = 20.0) -> DataFrame:
    """A lattice of positions around each query: qid, probe, x, y."""
    step = 2 * reach / (side - 1)
    grid = queries.sparkSession.range(side * side).withColumnRenamed("id", "probe")
    dx = F.floor(F.col("probe") / side) * F.lit(step) - F.lit(reach)
    dy = (F.col("probe") % side) * F.lit(step) - F.lit(reach)
    return queries.crossJoin(F.broadcast(grid)).select("qid", "probe", (F.col("x") + dx).alias("x"), (F.col("y") + dy).alias("y"))
