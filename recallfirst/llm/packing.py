"""Best-fit packing planned on the length histogram.

Documents become pieces of at most ``capacity`` tokens (only longer ones are cut). Best-fit decreasing then runs over
counts: the open sequences of equal room form one group, and a length's whole count is placed group by group, so the plan
has a size set by the capacity alone and holds for any number of documents. A plan row says which ranks within a length
go to which run of sequences at which offset. Pieces learn their rank within their length from windows over
(length, lane) plus lane offsets, so a length holding a third of all pieces is dealt over ``lanes`` tasks.

Defined cases: a null text is empty and becomes the end id alone; equal pieces are interchangeable; null doc_ids are carried; extra
columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import keep_table
from .tokens import distinct_words, slices, tokenizer

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, lane int"


def _cut(path: str, capacity: int, end_id: int, lanes: int):
    end = end_id.to_bytes(4, "little")

    def ids_of(texts: pa.Array):
        tok = tokenizer(path)
        if not tok.by_word:
            yield from tok._encode(texts.to_pylist())
            return
        words, index, first = distinct_words(texts)
        ids = tok.of_array(words).take(index)
        at = np.frombuffer(ids.buffers()[1], np.int64)[ids.offset :] if len(ids) else np.zeros(1, np.int64)
        held = ids.buffers()[2] or b""
        for a, b in zip(first, first[1:], strict=False):
            yield bytes(memoryview(held)[at[a] : at[b]])

    def run(batches):
        lane = 0
        for big in batches:
            for b in slices(big, "text"):
                out = [[] for _ in range(6)]
                for doc, ids in zip(b.column("doc_id").to_pylist(), ids_of(pc.fill_null(b.column("text"), "")), strict=True):
                    ids += end
                    for piece, at in enumerate(range(0, len(ids), 4 * capacity)):
                        part = ids[at : at + 4 * capacity]
                        lane = (lane + 1) % lanes
                        for column, v in zip(out, (doc, piece, at // 4, len(part) // 4, zlib.crc32(part), lane), strict=True):
                            column.append(v)
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32", "lane"])

    return run


def plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Best-fit decreasing over counts: rows (length, first rank, last rank, first sequence, offset)."""
    rooms: list[int] = []
    groups: dict[int, list[tuple[int, int]]] = {}
    out, fresh = [], 0

    def open_group(room: int, seq: int, n: int) -> None:
        if room and n:
            if room not in groups:
                groups[room] = []
                insort(rooms, room)
            groups[room].append((seq, n))

    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        while left:
            i = bisect_left(rooms, length)
            if i < len(rooms):
                room = rooms[i]
                seq, n = groups[room].pop()
                if not groups[room]:
                    del groups[room]
                    rooms.pop(i)
                take = min(n, left)
                out.append((length, rank, rank + take - 1, seq, capacity - room))
                open_group(room, seq + take, n - take)
                open_group(room - length, seq, take)
                rank, left = rank + take, left - take
                continue
            each = capacity // length
            full = left // each
            n, deep = (full, each) if full else (1, left)
            for k in range(deep):
                out.append((length, rank, rank + n - 1, fresh, k * length))
                rank += n
            open_group(capacity - deep * length, fresh, n)
            fresh, left = fresh + n, left - n * deep
    return out


def pieces(docs: DataFrame, path: str, capacity: int = 4096, end_id: int = 1, lanes: int = 32) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_cut(path, capacity, end_id, lanes), PIECES)


def pack(docs: DataFrame, path: str, capacity: int = 4096, end_id: int = 1, lanes: int = 32) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece."""
    spark = docs.sparkSession
    cut = keep_table(pieces(docs, path, capacity, end_id, lanes), "pack-pieces")
    # at most capacity x lanes rows, whatever the corpus
    per_lane = keep_table(cut.groupBy("length", "lane").agg(F.count("*").alias("n")), "pack-lengths")
    before = F.sum("n").over(Window.partitionBy("length").orderBy("lane").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("n")
    bases = per_lane.select("length", "lane", before.alias("base"))
    counts = {r["length"]: r["n"] for r in per_lane.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    plans = spark.createDataFrame(plan(counts, capacity), "p_length long, lo long, hi long, seq long, offset long")
    order = Window.partitionBy("length", "lane").orderBy("doc_id", "piece", "ids_crc32")
    rows = cut.withColumn("r", F.row_number().over(order) - 1).join(F.broadcast(bases), ["length", "lane"]).withColumn("rank", F.col("base") + F.col("r"))
    rows = rows.join(F.broadcast(plans), (F.col("length") == F.col("p_length")) & F.col("rank").between(F.col("lo"), F.col("hi")))
    return rows.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("seq") + F.col("rank") - F.col("lo")).alias("sequence_id"), "offset")


def op8_packing(spark, sf_dir):
    from recallfirst import _tokenizer_assets

    from .common import documents

    return pack(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))
