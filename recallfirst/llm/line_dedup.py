"""Line dedup: drop lines that many documents repeat, keeping them in one document.

Hashes of long lines are range-partitioned over the hash space and sorted inside a partition by document (largest
first) and position; one streaming window pass sees the first occurrence of every line and counts its documents. Only
positions to drop leave that pass, and they come back as a sparse bitmap per document - 64 lines a word, words without
a dropped line left out - so no text is shuffled before the bitmaps are applied.

Hot lines: a bounded histogram of 65,536 hash buckets shows buckets with far more rows than a partition should get.
Their rows are dealt over as many salts as needed; each salt reports the head of its stream, heads are merged per line,
and the merged verdict joins back to the salted rows (a join adaptive execution can split).

Defined cases: a null or empty text is one empty line; a document is a (doc_id, text) pair, so a repeated row is the
same document and gets the same result; a null doc_id ranks below every other; extra columns are ignored; an empty
table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import WHITE, ascii_lower, keep_table, partitions

BUCKETS = 65_536


def _documents(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("text_hash", F.xxhash64("text"))


def _lines(docs: DataFrame, min_chars: int) -> DataFrame:
    low = F.split(ascii_lower(F.col("text")), "\n", -1)
    rows = _documents(docs).select("doc_id", "text_hash", F.posexplode(low).alias("pos", "line"))
    rows = rows.withColumn("key", F.btrim("line", F.lit(WHITE))).filter(F.length("key") >= min_chars)
    return rows.select("doc_id", "text_hash", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), "key").alias("h2"))


def _hot_buckets(lines: DataFrame, parts: int) -> DataFrame:
    """(bucket, n_salts) of hash buckets too large for one partition; at most 4 rows a partition."""
    counts = keep_table(lines.groupBy(F.pmod("h1", F.lit(BUCKETS)).cast("int").alias("bucket")).agg(F.count("*").alias("n")), "line-buckets")
    total = counts.agg(F.sum("n")).first()[0] or 0
    limit = max(256, total // (4 * parts))
    return counts.filter(F.col("n") > limit).select("bucket", F.ceil(F.col("n") / F.lit(limit)).cast("int").alias("n_salts"))


def keep_bitmaps(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """(doc_id, text_hash, n_dropped, words array<struct<word int, bits long>>) for documents that lose a line.

    A line's key is the line with white space stripped at both ends and A-Z lower-cased. Keys of at least
    ``min_chars`` code points held by at least ``min_docs`` documents lose all their lines but those of the largest
    doc_id. Bit ``i`` of word ``w`` set means line ``64 w + i`` goes.
    """
    spark, parts = docs.sparkSession, partitions(docs.sparkSession)
    lines = _lines(docs, min_chars)
    hot = _hot_buckets(lines, parts)
    rows = lines.join(F.broadcast(hot), F.pmod("h1", F.lit(BUCKETS)) == F.col("bucket"), "left")
    rows = rows.select("doc_id", "text_hash", "pos", "h1", "h2", F.when(F.col("n_salts") > 1, F.pmod(F.xxhash64("doc_id", "text_hash"), F.col("n_salts")).cast("int")).alias("salt"))
    # hashes are uniform, so equal slices of the hash space are a range partitioning that needs no sampling pass
    place = F.when(F.col("salt").isNull(), F.col("h1")).otherwise(F.xxhash64("h1", "h2", "salt"))
    slice_of = F.floor((F.shiftright(place, 11) + F.lit(1 << 52)) / F.lit(float(1 << 53)) * F.lit(parts)).cast("int")
    rows = rows.withColumn("slice", F.least(slice_of, F.lit(parts - 1))).repartitionById(parts, "slice")
    stream = Window.partitionBy("slice", "h1", "h2", "salt").orderBy(F.desc_nulls_last("doc_id"), "text_hash", "pos")
    whole = stream.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    other = ~(F.lag("doc_id").over(stream).eqNullSafe(F.col("doc_id")) & F.lag("text_hash").over(stream).eqNullSafe(F.col("text_hash")))
    rows = rows.withColumn("head", F.row_number().over(stream) == 1).withColumn("opens", (F.col("head") | other).cast("long"))
    rows = rows.withColumn("n_docs", F.sum("opens").over(whole)).withColumn("first_doc", F.first("doc_id").over(whole))
    drops = F.col("salt").isNull() & (F.col("n_docs") >= min_docs) & ~F.col("doc_id").eqNullSafe(F.col("first_doc"))
    marked = keep_table(rows.filter(F.col("salt").isNotNull() | drops).select("doc_id", "text_hash", "pos", "h1", "h2", "salt", "head", "n_docs", "first_doc"), "line-marks")
    salted = marked.filter(F.col("salt").isNotNull())
    merged = salted.filter("head").groupBy("h1", "h2").agg(F.sum("n_docs").alias("docs_all"), F.max("first_doc").alias("first_all"))
    merged = keep_table(merged.filter(F.col("docs_all") >= min_docs), "line-heads")
    late = salted.join(merged, ["h1", "h2"]).filter(~F.col("doc_id").eqNullSafe(F.col("first_all")))
    gone = marked.filter(F.col("salt").isNull()).select("doc_id", "text_hash", "pos").unionByName(late.select("doc_id", "text_hash", "pos"))
    words = gone.groupBy("doc_id", "text_hash", F.expr("cast(pos div 64 as int)").alias("word")).agg(F.expr("bit_or(shiftleft(1L, pos % 64))").alias("bits"))
    return words.groupBy("doc_id", "text_hash").agg(F.sum(F.bit_count("bits")).alias("n_dropped"), F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("words"))


#: One bit test per line against the document's own words; ``dense`` is built once per document.
_KEPT = """
element_at(transform(array(transform(sequence(0, cast((size(lines) - 1) div 64 as int)),
    w -> coalesce(element_at(words.bits, nullif(cast(array_position(words.word, w) as int), 0)), 0L))),
  dense -> array_join(filter(lines, (line, i) -> (shiftright(dense[cast(i div 64 as int)], cast(i % 64 as int)) & 1L) = 0L), '\n')), 1)
"""


def apply_bitmaps(docs: DataFrame, bitmaps: DataFrame) -> DataFrame:
    """(doc_id, n_lines, n_dropped, kept): the documents without their dropped lines."""
    texts = _documents(docs)
    same = texts["doc_id"].eqNullSafe(bitmaps["doc_id"]) & (texts["text_hash"] == bitmaps["text_hash"])
    rows = texts.join(bitmaps, same, "left").select(texts["doc_id"], "text", "n_dropped", "words")
    n_lines = F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))) + 1
    rows = rows.withColumn("lines", F.when(F.col("words").isNotNull(), F.split("text", "\n", -1)))
    kept = F.when(F.col("words").isNull(), F.col("text")).otherwise(F.expr(_KEPT))
    return rows.select("doc_id", n_lines.cast("long").alias("n_lines"), F.coalesce("n_dropped", F.lit(0)).cast("long").alias("n_dropped"), kept.alias("kept"))


def drop_repeated_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    return apply_bitmaps(docs, keep_bitmaps(docs, min_chars, min_docs))


def op1_line_dedup(spark, sf_dir):
    from .common import documents

    out = drop_repeated_lines(documents(spark, sf_dir))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


ORACLE = r"""
WITH lines AS (
  SELECT doc_id, u.pos AS pos, u.line AS line,
         translate(trim(u.line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM documents, LATERAL (SELECT unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos) u),
frequent AS (SELECT key, max(doc_id) AS home FROM lines WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5)
SELECT l.doc_id, count(*) AS n_lines, count(*) FILTER (WHERE f.key IS NOT NULL AND l.doc_id <> f.home) AS n_dropped,
       sha256(coalesce(string_agg(l.line, chr(10) ORDER BY l.pos) FILTER (WHERE f.key IS NULL OR l.doc_id = f.home), '')) AS kept_sha256
FROM lines l LEFT JOIN frequent f ON l.key = f.key GROUP BY l.doc_id
"""
