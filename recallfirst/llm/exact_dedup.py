"""Exact dedup by progressive refinement: length, then a hash of the first characters, then a hash of the whole.

Texts are equal when identical after deleting white space. Each pass looks closer at fewer rows: the first counts normalised
lengths, the second takes prefix hashes of rows whose length another row shares, the third full hashes of rows whose (length,
prefix) another row shares. What survives a pass is told to the next as a bounded set of hash buckets (at most ``max_buckets``, so it may
be broadcast at any corpus size); a row in a bucket by chance costs one more hash and changes no result. Groups are
formed on SHA-256 of the normalised text, with counts combined before the shuffle, so a group holding a third of all rows
arrives as one row a map task; only groups of two or more go back to their rows, by a join that adaptive execution can split.

Defined cases: a null text counts as empty, and empty texts are equal; of equal texts the row with most code points in
its original text stays, then the smallest doc_id (null ids last), and of rows repeating that doc_id and length exactly one. Extra
columns are ignored by ``exact_dedup`` and kept by ``keep_first_copies``; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep_table, small, without_white

PREFIX_CHARS = 64


def _narrow(docs: DataFrame) -> DataFrame:
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.withColumn("normal", without_white(F.col("text")))
    return rows.select("doc_id", F.length("text").alias("chars"), F.length("normal").alias("size"), "normal", "text")


def _bucket(max_buckets: int, *of: str):
    return F.pmod(F.xxhash64(*of), F.lit(max_buckets)).cast("int")


def _shared(rows: DataFrame, keys: list[str], max_buckets: int, label: str) -> DataFrame:
    """Buckets of the keys that at least two rows share; the table has at most ``max_buckets`` rows."""
    groups = rows.groupBy(*keys).agg(F.count("*").alias("n")).filter("n > 1")
    return keep_table(groups.select(_bucket(max_buckets, *keys).alias(label)).distinct(), f"copies-{label}")


def fingerprints(docs: DataFrame, max_buckets: int = 1 << 18, digests: bool = False, originals: bool = False) -> DataFrame:
    """(doc_id, chars, size, sha[, text_sha256][, tag]): sha is null where the refinement has already shown the row
    to be unique. ``digests`` adds the hash of every row, in the same pass and below every join, so no text is shuffled;
    ``originals`` adds a hash of the text with its white space."""
    narrow = _narrow(docs).withColumn("length_bucket", _bucket(max_buckets, "size"))
    lengths = _shared(narrow.select("size"), ["size"], max_buckets, "length")
    by_length = narrow.join(F.broadcast(lengths), F.col("length_bucket") == F.col("length"), "left")
    prefix = F.when(F.col("length").isNotNull(), F.xxhash64(F.substring("normal", 1, PREFIX_CHARS)))
    by_length = by_length.withColumn("prefix", prefix)
    prefixes = _shared(by_length.filter("length is not null").select("size", "prefix"), ["size", "prefix"], max_buckets, "bucket")
    rows = by_length.withColumn("b", F.when(F.col("length").isNotNull(), _bucket(max_buckets, "size", "prefix"))).join(F.broadcast(prefixes), F.col("b") == F.col("bucket"), "left")
    full = F.sha2("normal", 256)
    if digests:
        rows = rows.withColumn("text_sha256", full)
        return rows.select("doc_id", "chars", "size", F.when(F.col("bucket").isNotNull(), F.col("text_sha256")).alias("sha"), "text_sha256")
    held = F.col("bucket").isNotNull()
    more = [F.xxhash64("text").alias("tag")] if originals else []
    return rows.select("doc_id", "chars", "size", F.when(held, full).alias("sha"), *more)


def copy_groups(prints: DataFrame) -> DataFrame:
    """(sha, keep_id, keep_chars, times, group_size) of the groups with at least two rows; ``times`` rows repeat the one that stays."""
    same = prints.filter(F.col("sha").isNotNull()).groupBy("sha", "chars", "doc_id").agg(F.count("*").alias("n"))
    first = F.min(F.struct((-F.col("chars")).alias("c"), F.col("doc_id").isNull().alias("x"), "doc_id", "n")).alias("first")
    groups = same.groupBy("sha").agg(F.sum("n").alias("group_size"), first).filter("group_size > 1")
    return groups.select("sha", F.col("first.doc_id").alias("keep_id"), (-F.col("first.c")).alias("keep_chars"), F.col("first.n").alias("times"), "group_size")


def exact_dedup(docs: DataFrame, max_buckets: int = 1 << 18, digests: bool = False) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, and text_sha256 when ``digests``."""
    prints = fingerprints(docs, max_buckets, digests)
    groups = keep_table(copy_groups(prints), "copies-groups").withColumnRenamed("sha", "group_sha")
    # rows already known to be alone must not meet on one null key
    key = F.coalesce("sha", F.hex(F.xxhash64("doc_id")))
    rows = prints.join(groups, key == F.col("group_sha"), "left")
    alone = F.col("group_sha").isNull()
    first = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("chars") == F.col("keep_chars"))
    names = ["doc_id", "keep_id", "group_size", "kept", *(["text_sha256"] if digests else [])]
    made = {"keep_id": F.when(alone, F.col("doc_id")).otherwise(F.col("keep_id")), "group_size": F.coalesce("group_size", F.lit(1)).cast("long"), "kept": alone | first}
    twice = groups.filter("times > 1")
    if twice.isEmpty():
        return rows.withColumns(made).select(*names)
    # rows that repeat the one that stays are alike in every column returned, so their counts stand for them: one is kept
    once = rows.filter(alone | ~first | (F.col("times") == 1)).withColumns(made).select(*names)
    blocks = twice.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.expr("(times - 1) div 65536"))))
    each = blocks.withColumn("i", F.explode(F.sequence(F.col("block") * 65536, F.least("times", (F.col("block") + 1) * 65536) - 1)))
    each = each.select(F.col("keep_id").alias("doc_id"), "keep_id", F.col("group_size").cast("long").alias("group_size"), (F.col("i") == 0).alias("kept"), *([F.col("group_sha").alias("text_sha256")] if digests else []))
    return once.unionByName(each)


def keep_first_copies(docs: DataFrame) -> DataFrame:
    """``docs`` with exactly one row of each set of equal texts; all columns as they were. A row is told apart by doc_id and
    a hash and the length of its original text, so null or repeated doc_ids neither save a copy nor take another text with it."""
    original = F.coalesce(docs["text"], F.lit(""))
    tag, chars = F.xxhash64(original), F.length(original)
    rows = keep_table(fingerprints(docs, originals=True).filter(F.col("sha").isNotNull()).select("doc_id", "chars", "sha", "tag"), "copies-rows")
    same = rows.groupBy("sha", "chars", "doc_id", "tag").agg(F.count("*").alias("n"))
    first = F.min(F.struct((-F.col("chars")).alias("c"), F.col("doc_id").isNull().alias("x"), "doc_id", "tag", "n")).alias("first")
    groups = same.groupBy("sha").agg(F.sum("n").alias("group_size"), first).filter("group_size > 1")
    groups = keep_table(groups.select(F.col("sha").alias("group_sha"), F.col("first.doc_id").alias("keep_id"), F.col("first.tag").alias("keep_tag"), (-F.col("first.c")).alias("keep_chars"), F.col("first.n").alias("times")), "copies-groups")
    copies = rows.join(groups, F.col("sha") == F.col("group_sha"))
    is_first = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("tag") == F.col("keep_tag")) & (F.col("chars") == F.col("keep_chars"))
    gone = copies.filter(~is_first).select(F.col("doc_id").alias("gone_id"), F.col("tag").alias("gone_tag"), F.col("chars").alias("gone_chars"))
    gone = small(keep_table(gone.distinct(), "copies-gone"))
    left = docs.join(gone, docs["doc_id"].cast("long").eqNullSafe(gone["gone_id"]) & (tag == gone["gone_tag"]) & (chars == gone["gone_chars"]), "left_anti")
    twice = groups.filter("times > 1").select("keep_id", "keep_tag", "keep_chars")
    if twice.isEmpty():
        return left
    # rows that repeat both doc_id and text: one of each, combined before the shuffle
    is_twice = docs["doc_id"].cast("long").eqNullSafe(twice["keep_id"]) & (tag == twice["keep_tag"]) & (chars == twice["keep_chars"])
    whole = F.struct(*[docs[c] for c in docs.columns])
    one = left.join(twice, is_twice, "left_semi").select(docs["doc_id"].alias("_id"), original.alias("_text"), whole.alias("_row"))
    one = one.groupBy("_id", "_text").agg(F.min_by("_row", F.to_json("_row")).alias("_row")).select("_row.*")
    return left.join(twice, is_twice, "left_anti").unionByName(one)


def op2_exact_dedup(spark, sf_dir):
    from .common import documents

    return exact_dedup(documents(spark, sf_dir), digests=True).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


ORACLE = r"""
WITH t AS (SELECT doc_id, length(coalesce(text, '')) AS chars, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS normal FROM documents),
r AS (SELECT doc_id, sha256(normal) AS text_sha256, count(*) OVER (PARTITION BY normal) AS group_size,
             first_value(doc_id) OVER (PARTITION BY normal ORDER BY chars DESC, doc_id) AS keep_id FROM t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM r
"""
