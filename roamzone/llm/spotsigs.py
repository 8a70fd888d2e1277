"""Document fingerprints from anchored word chains, with native expressions only.

A signature starts at a common word (anchor) and chains the next content words after it. A document's
fingerprint is its set of signatures; likeness is the Jaccard index of two sets. For matching, equal
sets are one class, classes are dealt into partitions by set length (a pair of the wanted likeness lies in one
or in two neighbouring ones), and candidates share one of the signatures that such a pair cannot all miss.

Cases: null text counts as empty and has an empty set; two empty sets have likeness 1, an empty and a
non-empty one 0; beside its chains each text has all pairs of neighbouring words, so that an anchor more
or less changes its set by a few; texts without words have their own hash; null doc_ids sort first; rows that share a doc_id follow each other by text; with one
row the next document is the row itself; an empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roamzone.llm.common import id_text

# Common words of four languages that start a chain and are never part of one.
ANCHORS = tuple(
    "the a an of and to in is that it for on was with as be by this from at are or not "
    "der die das und ist ein eine den von zu mit des auf für im dem nicht "
    "le la les un une de du et est que qui dans en pour sur par au avec ce pas "
    "el los las una del y es por con para su al lo como más".split()
)
CHAIN = 2


def with_signatures(df: DataFrame, text: str, out: str) -> DataFrame:
    """Adds the sorted distinct 32-bit signatures of a text column: its chains and its word pairs."""
    words, anchors, content = f"_{out}_words", f"_{out}_anchors", f"_{out}_content"
    common = lambda w: w.isin(*ANCHORS)
    df = df.withColumn(words, F.filter(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != ""))
    df = df.withColumn(anchors, F.array_compact(F.transform(words, lambda w, i: F.when(common(w), i))))
    df = df.withColumn(content, F.filter(words, lambda w: ~common(w)))
    hashed = lambda *c: F.xxhash64(*c).bitwiseAND(F.lit(0xFFFFFFFF))
    # before the j-th anchor, at word a, stand a - j content words
    chains = F.transform(anchors, lambda a, j: hashed(F.get(F.col(words), a), *[F.get(F.col(content), a - j + k) for k in range(CHAIN)]))
    pairs = F.transform(words, lambda w, i: hashed(w, F.get(F.col(words), i + 1)))
    bare = F.when(F.length(text) > 0, F.array(hashed(F.col(text)))).otherwise(F.array().cast("array<bigint>"))
    found = F.when(F.size(words) > 0, F.concat(chains, pairs)).otherwise(bare)
    return df.withColumn(out, F.array_sort(F.array_distinct(found))).drop(words, anchors, content)


def fingerprint(signatures: str) -> Column:
    return F.array_join(F.col(signatures).cast("array<string>"), " ")


def likeness(a: str, b: str) -> Column:
    """Jaccard index, pruned where the lengths alone leave nothing in common."""
    both = F.size(F.array_intersect(a, b))
    either = F.size(a) + F.size(b) - both
    return F.when((F.size(a) == 0) & (F.size(b) == 0), 1.0).when(F.least(F.size(a), F.size(b)) == 0, 0.0).otherwise(both / either)


def with_next(docs: DataFrame, rows_in_bucket: int = 500, most_buckets: int = 9216) -> DataFrame:
    """doc_id, text and next_text, the text of the following doc_id (after the last: the first).

    Documents are dealt into doc_id ranges by approximate quantiles; the first document of a range is
    sent to the range before it as well, the very first also to the last. Only quantiles and first ids
    (at most ``most_buckets`` of each) reach the driver.
    """
    n = docs.count()
    side = max(1, min(int(most_buckets**0.5), int((n / rows_in_bucket) ** 0.5)))
    cuts = docs.select(F.percentile_approx("doc_id", [i / side**2 for i in range(1, side**2)] or [0.5], 50_000)).first()[0] if n else None
    cuts = cuts or []
    if side > 1 and cuts:
        inner = [cuts[i * side : i * side + side - 1] for i in range(side)]
        outer = [cuts[i * side - 1] for i in range(1, side)]
        array = lambda xs: F.array(*[F.lit(x).cast("long") for x in xs])
        below = lambda xs: F.size(F.filter(xs, lambda x: x < F.col("doc_id")))
        first = below(array(outer))
        bucket = F.coalesce(first * side + below(F.get(F.array(*map(array, inner)), first)), F.lit(0))
    else:
        bucket = F.lit(0)
    dealt = docs.withColumn("bucket", bucket)
    heads = sorted((r["bucket"], r["head"]) for r in dealt.groupBy("bucket").agg(F.min("doc_id").alias("head")).collect() if r["head"] is not None)
    home = F.struct(F.col("bucket"), F.lit(0).alias("extra"))
    if heads:
        before = {heads[i][1]: heads[i - 1][0] for i in range(len(heads))}
        target = F.element_at(F.create_map(*[F.lit(x).cast("long") for pair in before.items() for x in pair]), F.col("doc_id")).cast("int")
        places = F.when(F.col("doc_id").isin(*before), F.array(home, F.struct(target.alias("bucket"), F.lit(1).alias("extra")))).otherwise(F.array(home))
    else:
        places = F.array(home)
    rows = dealt.withColumn("place", F.explode(places)).select("place.bucket", "place.extra", "doc_id", "text")
    window = Window.partitionBy("bucket").orderBy("extra", "doc_id", "text")
    return rows, window


def neighbours(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of each text and of its edited form, and likeness to the edited and the next text."""
    docs = id_text(docs, id_col, text_col).withColumn("text", F.coalesce("text", F.lit("")))
    rows, window = with_next(docs)
    rows = rows.withColumn("next_text", F.coalesce(F.lead("text").over(window), F.col("text")))
    rows = with_signatures(rows, "text", "signatures")
    rows = rows.withColumn("next_signatures", F.coalesce(F.lead("signatures").over(window), F.col("signatures")))
    rows = rows.where("extra = 0")
    n = F.length("text")
    quarter = F.floor(n / 4).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), n - quarter), F.substring(F.col("next_text"), F.lit(1), quarter))
    rows = with_signatures(rows.withColumn("edited", edited), "edited", "edited_signatures")
    return rows.select(
        "doc_id",
        n.cast("long").alias("n_chars"),
        F.sha2(F.col("edited"), 256).alias("edited_sha256"),
        fingerprint("signatures").alias("fingerprint"),
        fingerprint("edited_signatures").alias("edited_fingerprint"),
        likeness("signatures", "edited_signatures").alias("near_edited"),
        likeness("signatures", "next_signatures").alias("near_next"),
    )


def matches(docs: DataFrame, threshold: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """Pairs (a, b, likeness) of differing fingerprint classes and membership (doc_id, class).

    A class is named by its least doc_id. A set of n signatures, rarest first, must share one of its
    first n - ceil(threshold n) + 1 with any set that is like enough, and its partner's length is at most
    n / threshold: lengths are dealt into bands of that ratio, and a set is held against its own band and the next
    ones (the second next only for rounding). Texts without signatures are one class, like nothing else.
    """
    sets = with_signatures(id_text(docs, id_col, text_col), "text", "signatures").select("doc_id", "signatures")
    classes = sets.groupBy("signatures").agg(F.min("doc_id").alias("class"), F.count("*").alias("members"))
    membership = sets.join(classes, "signatures").select("doc_id", "class")
    one = classes.select("class", F.size("signatures").alias("n"), F.explode("signatures").alias("s"))
    frequency = one.groupBy("s").agg(F.count("*").alias("df"))
    ranked = one.join(frequency, "s").groupBy("class", "n").agg(F.sort_array(F.collect_list(F.struct("df", "s"))).alias("by_rarity"))
    prefix = F.slice("by_rarity", F.lit(1), F.col("n") - F.ceil(F.col("n") * threshold).cast("int") + 1)
    band = F.floor(F.log(F.col("n").cast("double")) / F.lit(-math.log(threshold))).cast("int") if threshold < 1 else F.col("n")
    index = ranked.select("class", "n", band.alias("band"), F.explode(F.transform(prefix, lambda x: x["s"])).alias("s"))
    a, b = index.withColumn("band", F.explode(F.array(*[F.col("band") + i for i in range(3)]))).alias("a"), index.alias("b")
    ordered = (F.col("a.n") < F.col("b.n")) | ((F.col("a.n") == F.col("b.n")) & (F.col("a.class") < F.col("b.class")))
    close = (F.col("a.s") == F.col("b.s")) & (F.col("a.band") == F.col("b.band")) & ordered & (F.col("a.n") >= F.col("b.n") * threshold)
    pairs = a.join(b, close).select(F.least("a.class", "b.class").alias("a"), F.greatest("a.class", "b.class").alias("b")).distinct()
    own = classes.select("class", "signatures")
    pairs = pairs.join(own.toDF("a", "sa"), "a").join(own.toDF("b", "sb"), "b").withColumn("likeness", likeness("sa", "sb"))
    return pairs.where(F.col("likeness") >= threshold).select("a", "b", "likeness"), membership
