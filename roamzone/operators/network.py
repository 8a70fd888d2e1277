"""Network distance on a weighted graph by frontier joins, and what rests on it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roamzone.plans.shared import checkpointed
from roamzone.sources.tables import UNIVERSE


def lattice(spark: SparkSession, side: int) -> DataFrame:
    """4-neighbour lattice in both directions: src, dst, length."""
    cells = spark.range(side * side).select(F.col("id").alias("src"), (F.col("id") / side).cast("long").alias("row"), (F.col("id") % side).alias("column"))
    near = F.array(*[F.struct(F.lit(r).alias("r"), F.lit(c).alias("c")) for r, c in ((0, 1), (1, 0), (0, -1), (-1, 0))])
    ways = cells.withColumn("way", F.explode(near)).select("src", (F.col("row") + F.col("way.r")).alias("row"), (F.col("column") + F.col("way.c")).alias("column"))
    ways = ways.where(F.col("row").between(0, side - 1) & F.col("column").between(0, side - 1)).withColumn("dst", F.col("row") * side + F.col("column"))
    return ways.select("src", "dst", (1 + ((F.col("src") * 31 + F.col("dst") * 31) % 101) / F.lit(101.0)).alias("length"))


def busy(edges: DataFrame, objs: DataFrame) -> DataFrame:
    """Edges made longer by the share of all objects (oid, vertex) at their two ends."""
    n = objs.groupBy("vertex").agg(F.count("*").alias("n"))
    ends = [n.select(F.col("vertex").alias(c), F.col("n").alias(f"n_{c}")) for c in ("src", "dst")]
    both = F.coalesce("n_src", F.lit(0)) + F.coalesce("n_dst", F.lit(0))
    whole = F.broadcast(objs.agg(F.greatest(F.count("*"), F.lit(1)).alias("whole")))  # one row
    longer = edges.join(ends[0], "src", "left").join(ends[1], "dst", "left").crossJoin(whole).select("src", "dst", (F.col("length") + both * F.lit(100.0) / F.col("whole")).alias("length"))
    return checkpointed(longer)  # each round of a search reads them


def vertex_of(objs: DataFrame, side: int) -> DataFrame:
    """Objects with the lattice vertex nearest to them."""
    at = lambda c: F.least(F.greatest(F.round(F.col(c) / F.lit(UNIVERSE) * (side - 1)), F.lit(0.0)), F.lit(side - 1.0)).cast("long")
    return objs.withColumn("vertex", at("y") * side + at("x"))


def distances(edges: DataFrame, sources: DataFrame, most_length: float = float("inf"), most_rounds: int = 10_000) -> DataFrame:
    """(qid, vertex, dist) of all vertices within reach of each source (qid, vertex).

    Rounds relax the edges of the vertices improved last; the known distances are checkpointed each few
    rounds. Rounds end when nothing improves; distances that
    still improve after ``most_rounds`` are an error.
    """
    known = sources.select("qid", "vertex", F.lit(0.0).alias("dist"), F.lit(True).alias("new"))
    for round_ in range(most_rounds):
        step = known.where("new").join(edges, F.col("vertex") == F.col("src")).select("qid", F.col("dst").alias("vertex"), (F.col("dist") + F.col("length")).alias("dist"), F.lit(True).alias("new")).where(F.col("dist") <= most_length)
        both = known.withColumn("new", F.lit(False)).unionByName(step)
        # at equal distance the old row wins, so a vertex is new only if it got nearer
        known = both.groupBy("qid", "vertex").agg(F.min(F.struct("dist", "new")).alias("b")).select("qid", "vertex", "b.dist", "b.new")
        if round_ % 4 == 3:
            known = checkpointed(known)
            if known.where("new").isEmpty():
                break
    else:
        if not known.where("new").isEmpty():
            raise ValueError(f"distances still improve after {most_rounds} rounds")
    return known.select("qid", "vertex", "dist")


def knn(objs: DataFrame, edges: DataFrame, sources: DataFrame, k: int) -> DataFrame:
    """The k network-nearest objects (oid, vertex) of each source."""
    near = distances(edges, sources).join(objs, "vertex")
    return near.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "oid"))).where(F.col("rank") <= k).select("qid", "rank", "oid", "dist")


def zone(objs: DataFrame, edges: DataFrame, sources: DataFrame) -> DataFrame:
    """(qid, vertex): vertices at which the skyline by network distance is that of the source.

    Distances from every member and object to all vertices decide it, so this is for graphs that a batch
    can hold; a client tests its vertex.
    """
    from roamzone.functions.dominance import complete

    vertices = edges.select(F.col("src").alias("vertex")).distinct()
    to = distances(edges, objs.select(F.col("oid").alias("qid"), "vertex")).withColumnsRenamed({"qid": "oid", "vertex": "at"})
    rows = objs.select("oid", "a").join(to, "oid")
    o, r = rows.alias("o"), rows.alias("r")
    members = o.join(r, (F.col("o.at") == F.col("r.at")) & complete(F.col("r.a"), F.col("r.dist"), F.col("o.a"), F.col("o.dist")), "left_anti")
    sets = members.groupBy("at").agg(F.array_sort(F.collect_list("oid")).alias("ids"))
    own = sources.join(sets, F.col("vertex") == F.col("at")).select("qid", "ids")
    return own.join(sets, "ids").join(vertices, F.col("at") == F.col("vertex"), "left_semi").select("qid", F.col("at").alias("vertex"))
