"""Exact deduplication by deterministic block naming, with DataFrame functions only.

A text's normal form lacks every character of ``[\\x20\\x09-\\x0D]``. Documents whose (length, fingerprint) no
other document has are alone for certain and leave at once. The others are cut into blocks of ``block``
characters; distinct blocks, sorted, get integer names, and adjacent pairs of names get names in turn until one
is left per document. Names compare content, so two texts share an identity only if they are equal.

A name is (hash bucket, rank of the content inside the bucket): it depends on the data alone, so a task that runs
again after a lost executor gives the same names, and no sort ever passes through a single task.

Defined results: a null text counts as empty; empty texts are equal to each other; repeated rows are one row each
and copies of each other; null ids sort before others among rows of equal length; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from timeplane.plans.lineage import cut

SPACES = r"[\x20\x09-\x0D]+"
BUCKET_BITS = 40


def normal_form(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACES, "")


def _named(distinct: DataFrame, keys: list[str], buckets: int) -> DataFrame:
    """Adds ``name``: exact, the same at every run, found by sorting inside hash buckets."""
    bucket = F.pmod(F.xxhash64(*keys), F.lit(buckets))
    rank = F.dense_rank().over(Window.partitionBy("_bucket").orderBy(*keys))
    return distinct.withColumn("_bucket", bucket).withColumn("name", F.shiftleft(F.col("_bucket"), BUCKET_BITS) + rank).drop("_bucket")


def _buckets(df: DataFrame) -> int:
    return 8 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def block_identities(docs: DataFrame, block: int) -> DataFrame:
    """(rid, norm) -> (rid, level, name): one collision-free identity for each row id; equal texts of equal length share it."""
    buckets = _buckets(docs)
    pieces = docs.select("rid", F.posexplode(F.regexp_extract_all("norm", F.lit(f"(?s).{{1,{block}}}"), F.lit(0))).alias("i", "piece"))
    pieces = pieces.withColumn("h", F.xxhash64("piece"))
    names = _named(pieces.select("h", "piece").distinct(), ["h", "piece"], buckets)
    level = pieces.join(names, ["h", "piece"]).select("rid", "i", "name").transform(cut)
    done, depth = None, 0
    while True:
        last = level.groupBy("rid").agg(F.max("i").alias("last"))
        finished = last.filter("last = 0").join(level, "rid").select("rid", F.lit(depth).alias("level"), "name")
        done = finished if done is None else done.unionByName(finished)
        open_ = level.join(last.filter("last > 0").select("rid"), "rid", "left_semi")
        half = F.expr("i div 2").cast("int")
        pairs = open_.groupBy("rid", half.alias("i")).agg(
            F.max(F.when(F.col("i") % 2 == 0, F.col("name"))).alias("a"),
            F.coalesce(F.max(F.when(F.col("i") % 2 == 1, F.col("name"))), F.lit(-1)).alias("b"),
        )
        named = _named(pairs.select("a", "b").distinct(), ["a", "b"], buckets)
        level = pairs.join(named, ["a", "b"]).select("rid", "i", "name").transform(cut)
        depth += 1
        if level.isEmpty():
            return done


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = 4096) -> DataFrame:
    """One row per document: its id, keep_id, group_size, kept, text_sha256."""
    norm = normal_form(F.col(text_col))
    facts = docs.select(
        F.col(id_col).alias("id"),
        F.length(F.coalesce(F.col(text_col), F.lit(""))).alias("points"),
        F.length(norm).alias("size"),
        F.xxhash64(norm).alias("print"),
        F.sha2(norm, 256).alias("text_sha256"),
    ).transform(cut)
    shared = facts.groupBy("size", "print").count().filter("count > 1").drop("count").transform(cut)  # read from files, so that a large group can be split in the join
    suspects = facts.join(shared, ["size", "print"], "left_semi").filter("size > 0").select(F.struct("id", "text_sha256").alias("rid")).distinct()
    texts = docs.select(F.col(id_col).alias("id"), norm.alias("norm"))
    wanted = suspects.select(F.col("rid.id").alias("id")).distinct().hint("shuffle_hash")
    texts = texts.join(wanted, texts["id"].eqNullSafe(wanted["id"]), "left_semi")
    texts = texts.select(F.struct("id", F.sha2("norm", 256).alias("text_sha256")).alias("rid"), "norm")
    identity = block_identities(texts, block).dropDuplicates(["rid"])
    same_row = (facts["id"].eqNullSafe(identity["rid.id"])) & (facts["text_sha256"] == identity["rid.text_sha256"])
    keyed = facts.join(identity, same_row, "left").select("id", "points", "size", "print", "text_sha256", F.coalesce("level", F.lit(-1)).alias("level"), F.coalesce("name", F.lit(-1)).alias("name")).transform(cut)
    key = ["size", "print", "level", "name"]
    best = keyed.groupBy(*key).agg(F.count(F.lit(1)).alias("group_size"), F.min(F.struct((-F.col("points")).alias("p"), F.col("id").alias("keep_id"))).alias("best"))
    best = best.select(*key, "group_size", F.col("best.p").alias("p"), F.col("best.keep_id").alias("keep_id")).transform(cut)
    # Both sides come from files, so a group with a third of all rows can be split by adaptive execution.
    out = keyed.join(best, key)
    return out.select(F.col("id").alias(id_col), "keep_id", "group_size", (F.col("id").eqNullSafe(F.col("keep_id")) & (-F.col("points") == F.col("p"))).alias("kept"), "text_sha256")


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = 4096) -> DataFrame:
    """The documents that stay, with all their columns. Of rows that repeat both id and text any one stays."""
    kept = exact_groups(docs, id_col, text_col, block).filter("kept").groupBy(F.col(id_col).alias("__exact_id"), F.col("text_sha256").alias("__exact_sha")).agg(F.count(F.lit(1)).alias("__exact_n")).transform(cut)
    same = docs[id_col].eqNullSafe(kept["__exact_id"]) & (F.sha2(normal_form(docs[text_col]), 256) == kept["__exact_sha"])
    if kept.filter("__exact_n > 1").isEmpty():
        return docs.join(kept, same, "left_semi")
    one = docs.join(kept.filter("__exact_n = 1"), same, "left_semi")
    several = docs.join(kept.filter("__exact_n > 1"), same).dropDuplicates(["__exact_id", "__exact_sha"]).select(*[docs[c] for c in docs.columns])
    return one.unionByName(several)
