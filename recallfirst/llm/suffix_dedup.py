"""Suffix-array dedup: remove every byte covered by a long string that also starts somewhere else in the corpus.

1. Every ``length``-byte window names one anchor in it, the least hash among its short byte strings, a choice that depends on the
   window's bytes alone. Equal windows therefore name equal anchors, and consecutive windows with one anchor form a run: a
   few narrow rows per hundred bytes, without text. A run that follows itself, as in periodic text, is one row with its number of times.
2. Runs whose anchor occurs nowhere else leave (counts are combined before the shuffle). Runs of equal bytes, told by a 128-bit
   digest of those bytes, are one representative with a multiplicity; a hot passage arrives as one row a map task.
3. The representatives' bytes meet by anchor, a run that occurs again twice, and a two-stage suffix array with adjacent common prefixes
   finds every window that stands there more than once: all repeats are decided by the sort. Anchors with more representatives than
   ``block_limit`` are dealt over several blocks; each block then also reports its distinct windows in groups of ``NEAR`` neighbours by
   their place beside the anchor, under one fingerprint of the bytes all of a group share. Equal windows are in groups of equal
   fingerprints; only windows of groups seen by two blocks are looked at, and fingerprints of windows seen twice are repeated windows.
4. Found stretches return to all occurrences, and every document is cut once.

Defined cases: a null text is empty; texts shorter than ``length`` are untouched; the match may overlap itself or lie in a repeated row; rows
that repeat a doc_id and text count as separate occurrences and get equal results; a null doc_id is an id like any other; extra
columns are ignored; an empty table gives an empty result; long texts are read in overlapping parts.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .common import forget, keep_table, partitions, release, tidy
from .shingles import _mix, _powers
from .suffix_sort import common_prefixes, suffix_array
from .tokens import slices, worker_store

GRAM = 24
NEAR = 16
PART = 1 << 20
CHUNK_BYTES = 150_000


def _window_min(keys: np.ndarray, width: int) -> np.ndarray:
    """Minimum over each window of ``width`` keys, by doubling."""
    out, done = keys, 1
    while done * 2 <= width:
        out = np.minimum(out[:-done], out[done:])
        done *= 2
    rest = width - done
    return np.minimum(out[: len(out) - rest], out[rest:]) if rest else out


def runs_of(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, length: int, store: dict):
    """Runs of the windows inside texts [starts, ends) of ``buf``: (text, first window, last window, anchor hash, anchor's place)."""
    none = [np.zeros(0, np.int64)] * 5
    n = len(buf)
    if n < length:
        return none
    up, down = _powers(n + 1, store)
    run = np.zeros(n + 1, np.uint64)
    np.cumsum(store["letters"][buf.astype(np.int64) ^ 255] * up[:n] + buf.astype(np.uint64) * (up[:n] << np.uint64(7)), out=run[1:])
    grams = _mix((run[GRAM:] - run[:-GRAM]) * down[: n - GRAM + 1])
    key = (grams & np.uint64(0xFFFFFFFFFF000000)) | np.arange(len(grams), dtype=np.uint64)
    anchor = (_window_min(key, length - GRAM + 1) & np.uint64(0xFFFFFF)).astype(np.int64)  # one per window start
    has = ends - starts >= length
    texts = np.flatnonzero(has)
    if not len(texts):
        return none
    counts = (ends - starts - length + 1)[texts]
    owner = np.repeat(texts, counts)
    at = np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts) + starts[owner]
    named = anchor[at]
    opens = np.ones(len(at), bool)
    opens[1:] = (named[1:] != named[:-1]) | (owner[1:] != owner[:-1])
    a = np.flatnonzero(opens)
    b = np.append(a[1:], len(at)) - 1
    s0, s1 = at[a], at[b]
    return owner[a], s0, s1, grams[named[a]].view(np.int64), named[a]


def anchor_places(runs: list[bytes], length: int, store: dict) -> list[int]:
    """Where the anchor stands in each run: all windows of a run name the same, so the first one tells."""
    if not runs:
        return []
    at = np.arange(len(runs)) * length
    *_, places = runs_of(np.frombuffer(b"".join([r[:length] for r in runs]), np.uint8), at, at + length, length, store)
    return (places - at).tolist()


def digests(raw: bytes, s0: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits over the bytes of each run, as two numbers."""
    view, of = memoryview(raw), hashlib.blake2b
    both = b"".join([of(view[i:j], digest_size=16).digest() for i, j in zip(s0.tolist(), ends.tolist(), strict=True)])
    both = np.frombuffer(both, np.int64).reshape(-1, 2)
    return both[:, 0], both[:, 1]


def _runs(length: int):
    def run(batches):
        store = worker_store()
        for big in batches:
            for b in slices(big, "text", PART):
                texts = pc.cast(pc.fill_null(b.column("text"), ""), pa.binary()).to_pylist()
                ids, tags = b.column("doc_id"), b.column("tag")
                for rows, base, parts in _parts(texts, length):
                    sizes = np.array([len(p) for p in parts], np.int64)
                    ends = np.cumsum(sizes)
                    raw = b"".join(parts)
                    owner, s0, s1, anchor, _ = runs_of(np.frombuffer(raw, np.uint8), ends - sizes, ends, length, store)
                    c1, c2 = digests(raw, s0, s1 + length)
                    opens = np.ones(len(owner), bool)
                    opens[1:] = (owner[1:] != owner[:-1]) | (c1[1:] != c1[:-1]) | (c2[1:] != c2[:-1])  # runs of a text leave no window out
                    first = np.flatnonzero(opens)
                    times = np.diff(np.append(first, len(owner)))
                    owner, s0, s1, anchor, c1, c2 = (x[first] for x in (owner, s0, s1, anchor, c1, c2))
                    shift = base[owner] - (ends - sizes)[owner] if len(owner) else s0
                    pick = pa.array(rows[owner] if len(owner) else owner)
                    yield pa.RecordBatch.from_arrays([ids.take(pick), tags.take(pick), pa.array(s0 + shift), pa.array(s1 + shift), pa.array(anchor), pa.array(c1), pa.array(c2), pa.array(times)], ["doc_id", "tag", "s0", "s1", "anchor", "c1", "c2", "times"])

    return run


def _parts(texts: list[bytes], length: int):
    """Groups of about PART bytes: rows, offsets and pieces; a longer text in pieces that overlap by length - 1."""
    rows, base, parts, held = [], [], [], 0
    for i, t in enumerate(texts):
        for at in range(0, max(1, len(t) - length + 1), PART):
            piece = t[at : at + PART + length - 1]
            if held and held + len(piece) > 2 * PART:
                yield np.array(rows), np.array(base), parts
                rows, base, parts, held = [], [], [], 0
            rows.append(i)
            base.append(at)
            parts.append(piece)
            held += len(piece)
    if parts:
        yield np.array(rows), np.array(base), parts


def repeated_windows(blocks: list[tuple[bytes, int]], length: int) -> list[np.ndarray]:
    """For (bytes, multiplicity) runs: which of each run's windows stand more than once in these runs, those of a multiplicity
    over one written twice."""
    written = [b for b, n in blocks for _ in range(2 if n > 1 else 1)]
    text = np.frombuffer(b"".join(written), np.uint8)
    sizes = np.array([len(b) for b in written], np.int64)
    starts = np.cumsum(sizes) - sizes
    opens = np.zeros(len(text) + 1, np.int8)
    opens[starts] += 1
    opens[starts + sizes - length + 1] -= 1
    window = np.cumsum(opens[:-1], dtype=np.int8) > 0
    order = suffix_array(text, length)
    order = order[window[order]]
    again = common_prefixes(text, order, length) >= length
    hit = np.zeros(len(text), bool)
    hit[order[again]] = True
    hit[order[np.flatnonzero(again) - 1]] = True
    first = np.cumsum([0] + [2 if n > 1 else 1 for _, n in blocks])[:-1]
    return [hit[starts[i] : starts[i] + sizes[i] - length + 1] for i in first]


def _sorted_blocks(length: int):
    """Per run with a repeated window: its stretches; for split anchors also one fingerprint per distinct window, in groups."""
    near = min(NEAR, length)

    def rows_of(group):
        found = repeated_windows([(g[5], g[3]) for g in group], length)
        places = iter(anchor_places([g[5] for g in group if g[4]], length, worker_store()))
        out, told = [], set()
        for (anchor, c1, c2, _, split, raw, block), hits in zip(group, found, strict=True):
            edge = np.flatnonzero(np.diff(np.concatenate([[0], hits.view(np.int8), [0]])))
            prints = []
            if split:
                view, place, groups = memoryview(raw), next(places), {}
                for i, hit in enumerate(hits.tolist()):
                    p = hashlib.blake2b(view[i : i + length], digest_size=16).digest()
                    if not hit:
                        groups.setdefault((place - i) // near, []).append((i, p))
                    elif p not in told:  # known to be repeated: told once a block, for the other blocks
                        told.add(p)
                        groups.setdefault((place - i) // near, []).append((-1, p))
                for k, windows in groups.items():  # starts lie k * near to k * near + near - 1 before the anchor
                    core = view[place - k * near : place - k * near - near + 1 + length]
                    prints.append((hashlib.blake2b(core, digest_size=16, salt=k.to_bytes(2)).digest(), windows))
            if len(edge) or prints:
                out.append((anchor, c1, c2, edge[0::2].tolist(), (edge[1::2] - 1).tolist(), block, prints))
        return out

    def batch(rows):
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.int32()), pa.int32())
        window = pa.struct([("i", pa.int32()), ("print", pa.binary())])
        prints = pa.array([[{"core": c, "windows": [{"i": i, "print": p} for i, p in w]} for c, w in r[6]] for r in rows], pa.list_(pa.struct([("core", pa.binary()), ("windows", pa.list_(window))])))
        return pa.RecordBatch.from_arrays([*[pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], prints], ["anchor", "c1", "c2", "first", "last", "block", "prints"])

    def run(batches):
        group, held, key = [], 0, None
        for b in batches:
            for anchor, block, c1, c2, n, split, raw in zip(*(b.column(i).to_pylist() for i in range(7)), strict=True):
                if (anchor, block) != key:
                    if held > CHUNK_BYTES:
                        if rows := rows_of(group):
                            yield batch(rows)
                        group, held = [], 0
                    key = (anchor, block)
                if group and group[-1][:3] == (anchor, c1, c2):  # rows that repeat doc_id and text send their runs again
                    continue
                group.append((anchor, c1, c2, n, split, raw, block))
                held += len(raw) * (2 if n > 1 else 1)
        if group and (rows := rows_of(group)):
            yield batch(rows)

    return run


def _documents(docs: DataFrame) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("tag"), text.alias("text"))


def repeated_stretches(docs: DataFrame, length: int = 200, block_limit: int = 1_000) -> DataFrame:
    """(doc_id, tag, a, b): byte stretches [a, b) to remove; they may overlap. ``tag`` tells apart texts of one doc_id."""
    spark = docs.sparkSession
    texts = _documents(docs)
    run = ["anchor", "c1", "c2"]
    runs = keep_table(texts.mapInArrow(tidy(_runs(length)), "doc_id long, tag long, s0 long, s1 long, anchor long, c1 long, c2 long, times long"), "suffix-runs")
    counts = keep_table(runs.groupBy("anchor").agg(F.sum("times").alias("n")).filter("n > 1").select("anchor"), "suffix-anchors")
    met = keep_table(runs.join(counts, "anchor"), "suffix-met")
    release(spark)
    reps = met.groupBy(*run).agg(F.sum("times").alias("n"), *[F.first(c).alias(c) for c in ("doc_id", "tag", "s0", "s1")])
    reps = keep_table(reps, "suffix-reps")
    many = reps.groupBy("anchor").agg(F.count("*").alias("k")).filter(F.col("k") > block_limit)
    many = keep_table(many.select("anchor", F.ceil(F.col("k") / F.lit(block_limit)).cast("int").alias("cuts")), "suffix-many")
    cut_reps = reps.join(many, "anchor", "left")
    wanted = F.struct("anchor", F.pmod("c1", F.coalesce("cuts", F.lit(1))).cast("int").alias("block"), "c1", "c2", "n", F.col("cuts").isNotNull().alias("split"), "s0", "s1")
    wanted = cut_reps.groupBy(F.col("doc_id").alias("w_id"), F.col("tag").alias("w_tag")).agg(F.collect_list(wanted).alias("w"))  # at most the runs of one text
    placed = texts.join(wanted, texts["doc_id"].eqNullSafe(F.col("w_id")) & (texts["tag"] == F.col("w_tag")))
    placed = placed.select(F.col("text").cast("binary").alias("raw"), F.explode("w").alias("w"))
    cut = F.expr(f"substring(raw, cast(w.s0 as int) + 1, cast(w.s1 - w.s0 as int) + {length})")
    placed = placed.select("w.anchor", "w.block", "w.c1", "w.c2", "w.n", "w.split", cut.alias("raw"))
    placed = placed.repartition(partitions(spark), "anchor", "block").sortWithinPartitions("anchor", "block", "c1", "c2")
    found = keep_table(placed.mapInArrow(tidy(_sorted_blocks(length)), "anchor long, c1 long, c2 long, first array<int>, last array<int>, block int, prints array<struct<core: binary, windows: array<struct<i: int, print: binary>>>>"), "suffix-found")
    forget(runs, reps, many)
    release(spark)
    groups = found.filter(F.size("prints") > 0).select(*run, "block", F.explode("prints").alias("g")).select(*run, "block", "g.core", "g.windows")
    shared = groups.groupBy("anchor", "core").agg(F.min("block").alias("lo"), F.max("block").alias("hi")).filter("lo < hi").drop("lo", "hi")
    prints = groups.join(shared, ["anchor", "core"]).select(*run, F.explode("windows").alias("p")).select(*run, "p.i", "p.print")
    twice = prints.groupBy("anchor", "print").agg(F.count("*").alias("k")).filter("k > 1").drop("k")
    across = prints.filter("i >= 0").join(twice, ["anchor", "print"]).select(*run, F.col("i").alias("x"), F.col("i").alias("y"))
    local = found.select(*run, F.explode(F.arrays_zip("first", "last")).alias("z")).select(*run, F.col("z.first").alias("x"), F.col("z.last").alias("y"))
    hits = keep_table(local.unionByName(across).distinct(), "suffix-hits")
    last = F.col("s0") + (F.col("times") - 1) * (F.col("s1") - F.col("s0") + 1)  # a run has fewer windows than one has bytes: no gap between its times
    return met.join(hits, run).select("doc_id", "tag", (F.col("s0") + F.col("x")).alias("a"), (last + F.col("y") + length).alias("b"))


def _cut_texts(batches):
    for big in batches:
        for b in slices(big, "text", 4 << 20):
            out = [[] for _ in range(4)]
            for t, cuts in zip(pc.cast(b.column("text"), pa.binary()).to_pylist(), b.column("cuts").to_pylist(), strict=True):
                kept, at, spans = [], 0, 0
                end = 0
                for c in sorted((c["a"], c["b"]) for c in cuts or ()):
                    if c[0] > end or not spans:
                        kept.append(t[at : c[0]])
                        spans += 1
                    end = max(end, c[1])
                    at = end
                kept.append(t[at:])
                rest = b"".join(kept)
                for column, v in zip(out, (len(t), len(t) - len(rest), spans, rest), strict=True):
                    column.append(v)
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary())
            arrays = [pa.array(c, k) for c, k in zip(out, kinds, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("tag"), *arrays], ["doc_id", "tag", "n_bytes", "n_removed", "n_spans", "kept"])


def remove_repeats(docs: DataFrame, length: int = 200, block_limit: int = 1_000) -> DataFrame:
    """(doc_id, tag, n_bytes, n_removed, n_spans, kept binary) of every row."""
    cuts = repeated_stretches(docs, length, block_limit).groupBy(F.col("doc_id").alias("c_id"), F.col("tag").alias("c_tag"))
    cuts = cuts.agg(F.collect_set(F.struct("a", "b")).alias("cuts"))  # at most the runs of one text
    texts = _documents(docs)
    rows = texts.join(cuts, texts["doc_id"].eqNullSafe(F.col("c_id")) & (texts["tag"] == F.col("c_tag")), "left")
    return rows.select("doc_id", "tag", "text", "cuts").mapInArrow(tidy(_cut_texts), "doc_id long, tag long, n_bytes long, n_removed long, n_spans long, kept binary")


@F.pandas_udf(StringType())
def _without(text: pd.Series, a: pd.Series, b: pd.Series) -> pd.Series:
    def one(t, starts, ends):
        if t is None or starts is None:
            return None
        raw, kept, at = t.encode(), [], 0
        for x, y in zip(starts, ends, strict=True):
            if x > at:
                kept.append(raw[at:x])
            at = max(at, y)
        return b"".join([*kept, raw[at:]]).decode("utf-8", "ignore")

    return pd.Series([one(*r) for r in zip(text, a, b, strict=True)], dtype=object)


def cut_repeats(docs: DataFrame, length: int = 200) -> DataFrame:
    """``docs`` with the repeated bytes of every text removed; all columns as they were, ``n_chars`` recounted.

    A cut inside a character leaves no half of it behind. Where ids repeat, the text's tag tells rows apart."""
    cuts = repeated_stretches(docs, length).groupBy(F.col("doc_id").alias("c_id"), F.col("tag").alias("c_tag"))
    cuts = cuts.agg(F.array_sort(F.collect_set(F.struct("a", "b"))).alias("cuts"))  # at most the runs of one text
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs["doc_id"].cast("long").alias("id"), F.xxhash64(F.coalesce(docs["text"], F.lit(""))).alias("tag"))
    rows = rows.join(cuts, F.col("id").eqNullSafe(F.col("c_id")) & (F.col("tag") == F.col("c_tag")), "left")
    cut = _without(F.col("row.text"), F.transform("cuts", lambda c: c["a"]), F.transform("cuts", lambda c: c["b"]))
    text = F.when(F.col("cuts").isNull(), F.col("row.text")).otherwise(cut)
    rows = rows.select("row", text.alias("left"))
    own = {c: F.col("row")[c] for c in docs.columns} | {"text": F.col("left")}
    if "n_chars" in own:
        own["n_chars"] = F.length("left").cast(docs.schema["n_chars"].dataType)
    return rows.select(*[c.alias(k) for k, c in own.items()])


def op4_suffix_dedup(spark, sf_dir):
    from .common import documents

    rows = remove_repeats(documents(spark, sf_dir))
    return rows.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


#: Every window of every text as hexadecimal digits, grouped by its digest.
ORACLE = """
WITH d AS MATERIALIZED (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
k AS MATERIALIZED (SELECT doc_id, i, md5(substr(h, 2 * i + 1, 400)) AS g FROM (SELECT doc_id, h, unnest(range(n - 199)) AS i FROM d)),
r AS (SELECT doc_id, i FROM k WHERE g IN (SELECT g FROM k GROUP BY g HAVING count(*) > 1)),
o AS (SELECT doc_id, i, CASE WHEN i > lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 200 THEN 1 ELSE 0 END AS opens FROM r),
q AS (SELECT doc_id, i, sum(opens) OVER (PARTITION BY doc_id ORDER BY i) AS span FROM o),
c AS (SELECT doc_id, span, min(i) AS a, max(i) + 200 AS b FROM q GROUP BY doc_id, span),
p AS (SELECT c.doc_id, h, a, b, coalesce(lag(b) OVER (PARTITION BY c.doc_id ORDER BY a), 0) AS before FROM c JOIN d USING (doc_id)),
e AS (SELECT doc_id, string_agg(substr(h, 2 * before + 1, 2 * (a - before)), '' ORDER BY a) AS front, max(b) AS upto, sum(b - a) AS removed, count(*) AS spans FROM p GROUP BY doc_id)
SELECT doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(coalesce(removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(spans, 0) AS BIGINT) AS n_spans,
       sha256(unhex(CASE WHEN spans IS NULL THEN h ELSE front || substr(h, 2 * upto + 1) END)) AS kept_sha256
FROM d LEFT JOIN e USING (doc_id)
"""
