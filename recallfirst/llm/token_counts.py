"""Token counts: pieces are counted once per distinct pre-token, joined to per-document frequencies, and summed.

Pre-tokens are the words between white space, which no token of a word-end file crosses.

1. Every batch of texts reports its distinct pre-tokens and their uses; an aggregation, combined before its shuffle, makes the corpus
   vocabulary. Each entry's pieces are counted once.
2. The most used pre-tokens, at most ``most_common`` (a bound set by a parameter alone), are broadcast. A document's frequencies
   of these are joined and summed in place.
3. The frequencies of the others leave as (document, pre-token, uses) and meet their counts in an ordinary equi-join; sums by document are
   combined before their shuffle. A pre-token outside the most used has few uses, so no key of that join is hot.

Ids of a text are never built. Files whose tokens may cross white space are asked for whole texts instead, and only lengths are kept.

Defined cases: null and empty texts have no tokens; repeated rows are counted alike, each on its own; a null doc_id is carried; extra
columns are ignored; an empty table gives an empty result; a very long text is a batch of its own.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep_table, tidy
from .tokens import distinct_words, slices, tokenizer, worker_store

MOST_COMMON = 1 << 17
#: Longer pre-tokens are counted where they stand, so that no key of a shuffle is a whole document.
LONGEST = 256
SLICE = 4 << 20


def _sized(b) -> tuple[pa.Array, pa.Array]:
    texts = pc.fill_null(b.column("text"), "")
    return texts, pc.cast(pc.binary_length(pc.cast(texts, pa.binary())), pa.int64())


def _whole(path: str):
    """Counts by the file's library over whole texts."""

    def count(texts: list[str]) -> list[int]:
        if path.endswith(".model"):
            import sentencepiece

            store = worker_store()
            if path not in store:
                store[path] = sentencepiece.SentencePieceProcessor(model_file=path)
            return [len(x) for x in store[path].encode(texts, num_threads=1)]
        return [len(e) for e in tokenizer(path).whole.encode_batch_fast(texts, add_special_tokens=False)]

    def run(batches):
        for big in batches:
            for b in slices(big, "text", SLICE):
                texts, size = _sized(b)
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), size, pa.array(count(texts.to_pylist()), pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    return run


def _uses(batches):
    """(word, uses) of each slice of texts."""
    for big in batches:
        for b in slices(big, "text", SLICE):
            words = pc.ascii_split_whitespace(_sized(b)[0]).flatten().dictionary_encode()
            size = pc.binary_length(words.dictionary)  # 0 before leading and after trailing white space
            short = pc.and_(pc.greater(size, 0), pc.less_equal(size, LONGEST))
            uses = pa.array(np.bincount(words.indices.to_numpy(), minlength=len(words.dictionary)) if len(words) else [], pa.int64())
            yield pa.RecordBatch.from_arrays([words.dictionary.filter(short), uses.filter(short)], ["word", "uses"])


def _pieces(path: str):
    """(word, uses, pieces): the number of tokens of each distinct word."""

    def run(batches):
        for b in batches:
            n = [len(x) >> 2 for x in tokenizer(path).of_words(b.column("word").to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column("word"), b.column("uses"), pa.array(n, pa.int64())], ["word", "uses", "pieces"])

    return run


def vocabulary(docs: DataFrame, path: str) -> DataFrame:
    """(word, uses, pieces): every distinct pre-token of the texts, its uses in all texts, and its number of pieces."""
    uses = docs.select("text").mapInArrow(tidy(_uses), "word string, uses long").groupBy("word").agg(F.sum("uses").alias("uses"))
    return uses.mapInArrow(tidy(_pieces(path)), "word string, uses long, pieces long")


def most_used(words: DataFrame, most_common: int) -> list:
    """(word, pieces) of the ``most_common`` most used words. A histogram of uses, of some thousand classes at most, gives the cut,
    so no more rows than that reach the driver; a sort with a limit would send that many from every partition."""
    times = F.when(F.col("uses") < 1024, F.col("uses")).otherwise(1014 + F.floor(F.log2("uses")))
    rows = words.select("word", "pieces", times.alias("times"))
    held, top = 0, []
    for times, n in sorted(map(tuple, rows.groupBy("times").count().collect()), reverse=True):
        if held + n > most_common:
            top = rows.filter(F.col("times") == times).select("word", "pieces").limit(most_common - held).collect()
            return top + (rows.filter(F.col("times") > times).select("word", "pieces").collect() if held else [])
        held += n
    return rows.select("word", "pieces").collect()


def _sums(path: str, common):
    """(row, doc_id, n_bytes, known, others): tokens of broadcast pre-tokens, and the frequencies of all others."""

    def run(batches):
        words_held, pieces_held = (pa.array(x) for x in common.value)
        for big in batches:
            for b in slices(big, "text", SLICE):
                texts, size = _sized(b)
                words, index, first = distinct_words(texts)
                dictionary, index = words.cast(pa.string()), index.to_numpy().astype(np.int64)
                at = pc.index_in(dictionary, value_set=words_held)
                pieces = np.asarray(pc.fill_null(pieces_held.take(at), -1)) if len(words) else np.zeros(0, np.int64)
                here = [i for i, n in enumerate(pc.binary_length(dictionary).to_pylist()) if not 0 < n <= LONGEST]
                if here:
                    pieces = pieces.copy()
                    pieces[here] = [len(x) >> 2 for x in tokenizer(path).of_words(dictionary.take(pa.array(here)).to_pylist())]
                # frequencies per (document, word), then their join by the word's place among the distinct ones
                owner = np.repeat(np.arange(len(texts)), np.diff(first))
                code, uses = np.unique(owner * max(1, len(words)) + index, return_counts=True)
                doc, word = code // max(1, len(words)), code % max(1, len(words))
                known = pieces[word] >= 0 if len(word) else np.zeros(0, bool)
                sums = np.bincount(doc[known], uses[known] * pieces[word[known]], len(texts)).astype(np.int64) if len(word) else np.zeros(len(texts), np.int64)
                rare = ~known
                ends = np.searchsorted(doc[rare], np.arange(len(texts) + 1)).astype(np.int32)
                entries = pa.StructArray.from_arrays([dictionary.take(pa.array(word[rare])), pa.array(uses[rare], pa.int64())], ["word", "uses"])
                arrays = [b.column("row"), b.column("doc_id"), size, pa.array(sums), pa.ListArray.from_arrays(pa.array(ends), entries)]
                yield pa.RecordBatch.from_arrays(arrays, ["row", "doc_id", "n_bytes", "known", "others"])

    return run


def token_counts(docs: DataFrame, path: str, limit: int = 2048, most_common: int = MOST_COMMON) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit by the tokenizer file at ``path`` (.json or .model)."""
    spark = docs.sparkSession
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    if path.endswith(".model") or not tokenizer(path).by_word:
        rows = texts.mapInArrow(tidy(_whole(path)), "doc_id long, n_bytes long, n_tokens long")
        return rows.withColumn("over_limit", F.col("n_tokens") > limit)
    words = keep_table(vocabulary(texts, path), "tokens-vocabulary")
    top = most_used(words, most_common)
    common = spark.sparkContext.broadcast(([r[0] for r in top], [r[1] for r in top]))
    texts = texts.withColumn("row", F.monotonically_increasing_id())
    rows = texts.mapInArrow(tidy(_sums(path, common)), "row long, doc_id long, n_bytes long, known long, others array<struct<word: string, uses: long>>")
    rows = keep_table(rows, "tokens-documents")
    others = rows.select("row", F.explode("others").alias("x")).select("row", F.col("x.word").alias("own"), F.col("x.uses").alias("times"))
    late = others.join(words, F.col("own") == F.col("word")).groupBy("row").agg(F.sum(F.col("times") * F.col("pieces")).alias("late")).withColumnRenamed("row", "late_row")
    rows = rows.select("row", "doc_id", "n_bytes", "known").join(late, F.col("row") == F.col("late_row"), "left")
    rows = rows.select("doc_id", "n_bytes", (F.col("known") + F.coalesce("late", F.lit(0))).alias("n_tokens"))
    return rows.withColumn("over_limit", F.col("n_tokens") > limit)


def op10_token_counts(spark, sf_dir):
    from recallfirst import _tokenizer_assets

    from .common import documents

    return token_counts(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))
