"""N-gram Jaccard join: prefix-tree join over globally ordered shingle sets.

1. Shingle frequencies are counted over all documents into 2^20 hash buckets (a fixed-size table); their logarithm, then the hash, is the
   global order, rare shingles first.
2. Rows of equal sets collapse to one numbered set, told apart by 128 bits of a digest, never by doc_id. Of each set only the first quarter in that order, plus one, can hold
   the first shingle shared with a partner; these prefixes meet by shingle; each posting list is cut where sizes differ
   too much to link, drops sets whose remaining shingles cannot reach the overlap, and names its least set as their block.
3. A block first sees one small count sketch per document (how many shingles fall in each of 512 cells), which bounds every overlap
   from above; documents without a possible partner leave. The sets of the others travel to their blocks and form a prefix tree; every set walks it once, shared
   beginnings are counted once, and subtrees go when the shingles left on either side cannot reach the needed overlap.
   Pairs already connected are not compared, and a block emits at most one link per document.
4. Links, and the sets that one doc_id holds, are contracted to components on the cluster; a component is named by its least doc_id.

Posting lists of very frequent shingles are formed by an aggregation that combines before its shuffle and a join that can be split;
blocks over ``block_limit`` documents are dealt as a grid of cells, so no task holds an unbounded group and no pair is lost.

Defined cases: a null, empty or white-space text has no shingles and links with nothing; a shorter text than a shingle is one
shingle; rows repeating a doc_id are one document: all their texts are linked; rows with a null doc_id link like others and take the
least doc_id of their component, or null if it has none; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recallfirst.operators.components import connected

from .common import forget, keep_table, partitions, release, small, tidy
from .shingles import BUCKET_BITS, ordered, shingle_hashes
from .tokens import slices, worker_store

SLICES = 1024
SLICE_BYTES = 2 << 20
#: Frequency class from which posting lists are formed by aggregation and join instead of in a partition's memory.
HOT_CLASS = 20
CHUNK_ROWS = 100_000


def prefix_size(n: int) -> int:
    """Set elements among which the first shared one must lie: n - ceil(3 n / 4) + 1."""
    return n - (3 * n + 3) // 4 + 1 if n else 0


def _texts(batch) -> list[bytes]:
    return pc.cast(pc.fill_null(batch.column("text"), ""), pa.binary()).to_pylist()


def _count_buckets(width: int):
    def run(batches):
        counts = np.zeros(1 << BUCKET_BITS, np.uint32)
        store = worker_store()
        for big in batches:
            for b in slices(big, "text", SLICE_BYTES):
                sets = shingle_hashes(_texts(b), width, store)
                if sets:
                    bucket = (np.concatenate(sets) >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)
                    counts += np.bincount(bucket, minlength=len(counts)).astype(np.uint32)
        parts = counts.reshape(SLICES, -1)
        used = np.flatnonzero(parts.any(1))
        if len(used):
            yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array([parts[i].tobytes() for i in used], pa.binary())], ["slice", "counts"])

    return run


def _sum_buckets(batches):
    sums: dict[int, np.ndarray] = {}
    for b in batches:
        for k, raw in zip(b.column("slice").to_pylist(), b.column("counts").to_pylist(), strict=True):
            one = np.frombuffer(raw, np.uint32).astype(np.uint64)
            sums[k] = sums[k] + one if k in sums else one
    if sums:
        classes = [np.frexp(v.astype(np.float64))[1].astype(np.uint8).tobytes() for v in sums.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array(classes, pa.binary())], ["slice", "classes"])


def frequency_classes(docs: DataFrame, width: int) -> np.ndarray:
    """Logarithm of the number of documents in each shingle bucket: one byte a bucket, 1 MB whatever the corpus."""
    spark = docs.sparkSession
    parts = docs.select("text").mapInArrow(tidy(_count_buckets(width)), "slice int, counts binary")
    sums = parts.repartition(min(partitions(spark), SLICES), "slice").mapInArrow(tidy(_sum_buckets), "slice int, classes binary")
    out = np.zeros((SLICES, (1 << BUCKET_BITS) // SLICES), np.uint8)
    for r in sums.collect():
        out[r["slice"]] = np.frombuffer(bytes(r["classes"]), np.uint8)
    return out.reshape(-1)


def sketch(s: np.ndarray) -> bytes:
    """How many set elements fall in each of 512 cells, at most 255."""
    return np.minimum(np.bincount((s & np.uint64(511)).astype(np.int64), minlength=512), 255).astype(np.uint8).tobytes()


def _sets(width: int, shared):
    """(row, doc_id, tag, n, d1, d2, sketch, prefix) of every row."""

    def run(batches):
        store, classes = worker_store(), shared.value
        for big in batches:
            for b in slices(big, "text", SLICE_BYTES):
                n, d1, d2, cells, prefix = [], [], [], [], []
                for h in shingle_hashes(_texts(b), width, store):
                    s = ordered(h, classes)
                    d = np.frombuffer(hashlib.blake2b(s.tobytes(), digest_size=16).digest(), np.int64)
                    n.append(len(s))
                    d1.append(d[0])
                    d2.append(d[1])
                    cells.append(sketch(s))
                    prefix.append(s[: prefix_size(len(s))].view(np.int64))
                offsets = np.concatenate([[0], np.cumsum([len(p) for p in prefix])]).astype(np.int32)
                flat = np.concatenate(prefix) if prefix else np.zeros(0, np.int64)
                arrays = [b.column("row"), b.column("doc_id"), b.column("tag"), pa.array(n, pa.int64()), pa.array(d1, pa.int64()), pa.array(d2, pa.int64()), pa.array(cells, pa.binary()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))]
                yield pa.RecordBatch.from_arrays(arrays, ["row", "doc_id", "tag", "n", "d1", "d2", "sketch", "prefix"])

    return run


def _has_partner(segment: np.ndarray, size: np.ndarray, n: np.ndarray, rest: np.ndarray) -> np.ndarray:
    """Whether a row can link with another row of its segment: what both have left from the shared shingle on must reach
    the overlap that their sizes need. Rows are sorted by size within segments."""
    out = np.zeros(len(n), bool)
    wide = 64
    own = size[segment]
    for k in range(1, min(wide, int(size.max()) - 1 if len(size) else 0) + 1):
        i = np.flatnonzero(own > k)
        i = i[i + k < len(n)]
        i = i[segment[i] == segment[i + k]]
        ok = (7 * np.minimum(rest[i], rest[i + k]) >= 3 * (n[i] + n[i + k])) & (4 * n[i] >= 3 * n[i + k])
        out[i[ok]] = True
        out[i[ok] + k] = True
    starts = np.cumsum(size) - size
    for g in np.flatnonzero(size > wide + 1):
        s = slice(starts[g], starts[g] + size[g])
        m, r, found = n[s], rest[s], out[s]
        for x in range(0, len(m), 512):
            y = slice(x, x + 512)
            ok = (7 * np.minimum(r[y, None], r[None, :]) >= 3 * (m[y, None] + m[None, :])) & (4 * np.minimum(m[y, None], m[None, :]) >= 3 * np.maximum(m[y, None], m[None, :]))
            ok[np.arange(len(m[y])), np.arange(x, x + len(m[y]))] = False
            found[y] |= ok.any(1)
    return out


def _pairs(e, doc, n, rest):
    """(hub, doc) of whole posting lists, sorted by (e, n, doc), for every segment with documents that can link."""
    same = e[1:] == e[:-1]
    shared = np.zeros(len(e), bool)
    shared[1:] |= same
    shared[:-1] |= same
    if not shared.any():
        return np.zeros((2, 0), np.int64)
    e, doc, n, rest = e[shared], doc[shared], n[shared], rest[shared]
    opens = np.ones(len(e), bool)
    opens[1:] = (e[1:] != e[:-1]) | (4 * n[:-1] < 3 * n[1:])
    at = np.flatnonzero(opens)
    size = np.diff(np.append(at, len(e)))
    keep = _has_partner(np.repeat(np.arange(len(at)), size), size, n, rest)
    hub = np.repeat(np.minimum.reduceat(np.where(keep, doc, np.iinfo(np.int64).max), at), size)
    return np.unique(np.stack([hub[keep], doc[keep]]), axis=1) if keep.any() else np.zeros((2, 0), np.int64)


def _lists(batches):
    """Posting lists read as a sorted stream, a few thousand at a time; the last list of a chunk waits for its end."""
    held = [np.zeros(0, np.int64)] * 4
    for b in batches:
        held = [np.concatenate([h, b.column(i).to_numpy()]) for i, h in enumerate(held)]
        e = held[0]
        if len(e) < CHUNK_ROWS or e[0] == e[-1]:
            continue
        end = len(e) - int((e[::-1] != e[-1]).argmax())
        yield from _met(_pairs(*[h[:end] for h in held]))
        held = [h[end:] for h in held]
    if len(held[0]):
        yield from _met(_pairs(*held))


def _met(pairs):
    for i in range(0, pairs.shape[1], 50_000):
        yield pa.RecordBatch.from_arrays([pa.array(pairs[0, i : i + 50_000]), pa.array(pairs[1, i : i + 50_000])], ["hub", "doc"])


def blocks(reps: DataFrame, block_limit: int) -> DataFrame:
    """(hub, cell, side, doc) of sets that meet in a block; cells of one block cover all its pairs once."""
    rows = reps.select(F.posexplode("prefix").alias("i", "e"), "row", "n").select("e", F.col("row").alias("doc_id"), "n", (F.col("n") - F.col("i")).alias("rest"))
    is_hot = F.shiftrightunsigned("e", 58) >= HOT_CLASS
    cold = rows.filter(~is_hot).repartition(partitions(reps.sparkSession), "e").sortWithinPartitions("e", "n", "doc_id").mapInArrow(tidy(_lists), "hub long, doc long")
    hot = keep_table(rows.filter(is_hot).select("e", "doc_id").distinct(), "near-hot")
    heads = keep_table(hot.groupBy("e").agg(F.min("doc_id").alias("hub"), F.count("*").alias("k")).filter("k > 1").drop("k"), "near-heads")
    met = keep_table(cold.unionByName(hot.join(heads, "e").select("hub", F.col("doc_id").alias("doc"))).distinct(), "near-met")
    large = met.groupBy("hub").agg(F.count("*").alias("k")).filter(F.col("k") > block_limit)
    large = keep_table(large.select(F.col("hub").alias("big"), F.ceil(F.col("k") / F.lit(block_limit)).cast("int").alias("cuts")), "near-large")
    rows = met.join(large, F.col("hub") == F.col("big"), "left").withColumn("own", F.pmod(F.xxhash64("doc"), F.coalesce("cuts", F.lit(1))).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.coalesce("cuts", F.lit(1)) - 1)))
    cell = F.least("own", "other").cast("long") * (1 << 31) + F.greatest("own", "other")
    # a cell (i, j) holds cut i as side 0 and cut j as side 1; cell (i, i) compares within
    side = F.when(F.col("own") == F.col("other"), 2).when(F.col("own") < F.col("other"), 0).otherwise(1)
    return rows.select("hub", cell.alias("cell"), side.alias("side"), "doc")


def _possible(batches):
    """Rows (hub, cell, side, doc) of a block that some partner of the block can link with by their sketches."""

    def of(rows):
        n = np.array([r[4] for r in rows], np.int64)
        side = np.array([r[2] for r in rows])
        cells = np.frombuffer(b"".join(r[5] for r in rows), np.uint8).reshape(len(rows), 512)
        full = cells == 255
        any_full = full.any()
        stays = np.zeros(len(rows), bool)
        for i in range(len(rows) - 1):
            most = np.minimum(cells[i], cells[i + 1 :]).sum(1, dtype=np.int64)
            if any_full:
                most = np.where((full[i] & full[i + 1 :]).any(1), np.minimum(n[i], n[i + 1 :]), most)
            a, b = n[i], n[i + 1 :]
            ok = (7 * most >= 3 * (a + b)) & (4 * a >= 3 * b) & (4 * b >= 3 * a) & ((side[i] == 2) | (side[i] != side[i + 1 :]))
            if ok.any():
                stays[i] = True
                stays[i + 1 :] |= ok
        return [rows[i][:4] for i in np.flatnonzero(stays)]

    def batch(out):
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)], ["hub", "cell", "side", "doc"])

    key, rows, out = None, [], []
    for b in batches:
        for r in zip(*(b.column(i).to_pylist() for i in range(6)), strict=True):
            if r[:2] != key:
                if len(rows) > 1:
                    out += of(rows)
                key, rows = r[:2], []
                if len(out) > 10_000:
                    yield batch(out)
                    out = []
            rows.append(r)
    if len(rows) > 1:
        out += of(rows)
    if out:
        yield batch(out)


def _send_sets(width: int, shared):
    """(hub, cell, side, doc, set): a document's ordered set to each of its blocks."""

    def run(batches):
        store, classes = worker_store(), shared.value
        for big in batches:
            for b in slices(big, "text", SLICE_BYTES):
                out = [[] for _ in range(5)]
                last = None
                for doc, places, h in zip(b.column("node").to_pylist(), b.column("places").to_pylist(), shingle_hashes(_texts(b), width, store), strict=True):
                    if not len(h) or doc == last:  # a row repeated next to itself is sent once
                        continue
                    last = doc
                    raw = ordered(h, classes).tobytes()
                    for p in places:
                        for column, v in zip(out, (p["hub"], p["cell"], p["side"], doc, raw), strict=True):
                            column.append(v)
                        if sum(map(len, out[4][-64:])) > 8 << 20 or len(out[0]) >= 2_000:
                            yield _placed(out)
                            out = [[] for _ in range(5)]
                if out[0]:
                    yield _placed(out)

    return run


def _placed(out):
    kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["hub", "cell", "side", "doc", "set"])


class PrefixTree:
    """Compressed prefix tree over sorted sets; nodes are (depth, end, first set, last set, shortest, longest, children)."""

    def __init__(self, sets: list[np.ndarray]):
        self.sets = sets
        m = len(sets)
        self.size = np.array([len(s) for s in sets])
        self.shared = np.zeros(m, np.int64)  # elements shared with the set before
        for i in range(1, m):
            a, b = sets[i - 1], sets[i]
            k = min(len(a), len(b))
            d = np.flatnonzero(a[:k] != b[:k])
            self.shared[i] = d[0] if len(d) else k
        self.root = self._node(0, m - 1, 0)

    def _node(self, lo: int, hi: int, depth: int):
        """Iterative build, children before parents on an explicit stack."""
        done: dict[tuple[int, int], tuple] = {}
        stack = [(lo, hi, depth, False)]
        while stack:
            lo, hi, depth, ready = stack.pop()
            end = int(self.size[lo]) if lo == hi else int(self.shared[lo + 1 : hi + 1].min())
            if lo == hi:
                done[lo, hi] = (depth, end, lo, hi, end, end, ())
                continue
            cuts = [lo, *(lo + 1 + np.flatnonzero(self.shared[lo + 1 : hi + 1] == end)).tolist(), hi + 1]
            kids = [(a, b - 1) for a, b in zip(cuts, cuts[1:], strict=False)]
            if not ready:
                stack.append((lo, hi, depth, True))
                stack += [(a, b, end, False) for a, b in kids]
                continue
            sizes = self.size[lo : hi + 1]
            done[lo, hi] = (depth, end, lo, hi, int(sizes.min()), int(sizes.max()), tuple(done.pop(k) for k in kids))
        return done.popitem()[1]

    def links(self, probe: int, skip) -> list[int]:
        """Sets after ``probe`` with overlap of at least 3/7 of both sizes together, which is Jaccard 0.75 or more.

        ``skip(i)``: whether set i needs no answer."""
        a = self.sets[probe]
        n, out = len(a), []
        stack = [(self.root, 0, 0)]
        while stack:
            (depth, end, lo, hi, least, most, kids), overlap, used = stack.pop()
            if hi <= probe or 4 * most < 3 * n or 3 * least > 4 * n or (lo == hi and skip(lo)):
                continue
            need = -(-3 * (n + max(least, -(-3 * n // 4))) // 7)
            if overlap + min(n - used, most - depth) < need:
                continue
            if end > depth:
                segment = self.sets[lo][depth:end]
                at = np.searchsorted(a, segment)
                overlap += int((a[np.minimum(at, n - 1)] == segment).sum())
                used = int(at[-1])
            if lo == hi:
                if 7 * overlap >= 3 * (n + most):
                    out.append(lo)
            elif overlap + min(n - used, most - end) >= need:
                stack += [(k, overlap, used) for k in kids]
        return out


def block_links(docs: list[int], sides: list[int], raw: list[bytes]) -> list[tuple[int, int]]:
    """Links of one cell that connect documents not connected before; together they span all its links."""
    sets = [np.frombuffer(r, np.uint64) for r in raw]
    order = sorted(range(len(docs)), key=lambda i: (sets[i].byteswap().tobytes(), docs[i]))
    docs, sides, sets = ([x[i] for i in order] for x in (docs, sides, sets))
    parent = list(range(len(docs)))

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    tree, out = PrefixTree(sets), []
    for i in range(len(docs)):
        for j in tree.links(i, lambda j, i=i: find(i) == find(j) or sides[i] == sides[j] != 2):
            if sides[i] == sides[j] != 2:
                continue
            a, b = find(i), find(j)
            if a != b:
                parent[b] = a
                if docs[i] != docs[j]:
                    out.append((docs[i], docs[j]))
    return out


def _block_links(batches):
    key, docs, sides, raw, out = None, [], [], [], []
    for b in batches:
        for hub, cell, side, doc, r in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
            if (hub, cell) != key:
                if len(docs) > 1:
                    out += block_links(docs, sides, raw)
                key, docs, sides, raw = (hub, cell), [], [], []
            if docs and docs[-1] == doc and sides[-1] == side:  # rows repeating one text
                continue
            docs.append(doc)
            sides.append(side)
            raw.append(r)
        if len(out) > 10_000:
            yield _edges(out)
            out = []
    if len(docs) > 1:
        out += block_links(docs, sides, raw)
    if out:
        yield _edges(out)


def _edges(out):
    return pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int64())], ["u", "v"])


def near_duplicates(docs: DataFrame, width: int = 5, block_limit: int = 1500, tagged: bool = False) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row: components of Jaccard similarity 0.75 or more.

    ``tagged`` adds ``tag``, a hash of the row's text, and ``part``, a number of its component, which exists without a doc_id too."""
    spark = docs.sparkSession
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).withColumn("tag", F.xxhash64("text"))
    shared = spark.sparkContext.broadcast(frequency_classes(texts, width))
    numbered = texts.withColumn("row", F.monotonically_increasing_id())
    sets = keep_table(numbered.mapInArrow(tidy(_sets(width, shared)), "row long, doc_id long, tag long, n long, d1 long, d2 long, sketch binary, prefix array<long>"), "near-sets")
    # the first row of each set stands for it; one row a map task for each set, however many rows repeat it
    groups = sets.filter("n > 0").groupBy("n", "d1", "d2").agg(F.min("row").alias("first"), F.count("*").alias("k")).filter("k > 1")
    groups = keep_table(groups.select(F.col("n").alias("g_n"), F.col("d1").alias("g1"), F.col("d2").alias("g2"), "first"), "near-groups")
    same = (F.col("n") == F.col("g_n")) & (F.col("d1") == F.col("g1")) & (F.col("d2") == F.col("g2"))
    rows = sets.join(groups, same, "left").select("row", "doc_id", "tag", "n", F.when(F.col("n") > 0, F.coalesce("first", "row")).alias("node"))
    rows = keep_table(rows, "near-rows")
    copies = small(keep_table(rows.filter("row <> node").select("row"), "near-copies"))
    reps = sets.filter("n > 0").join(copies, "row", "left_anti")
    met = keep_table(blocks(reps, block_limit), "near-blocks")
    release(spark)
    known = met.join(reps.select("row", "n", "sketch"), F.col("doc") == F.col("row"))
    known = known.select("hub", "cell", "side", "doc", "n", "sketch").repartition(partitions(spark), "hub", "cell").sortWithinPartitions("hub", "cell")
    possible = keep_table(known.mapInArrow(tidy(_possible), "hub long, cell long, side int, doc long").distinct(), "near-possible")
    forget(sets, met)
    release(spark)
    places = possible.groupBy("doc").agg(F.collect_list(F.struct("hub", "cell", "side")).alias("places"))  # at most a prefix of places a set
    places = places.join(rows.select("row", F.col("doc_id").alias("own_id"), F.col("tag").alias("own_tag")), F.col("doc") == F.col("row"))
    places = small(keep_table(places.select(F.col("doc").alias("node"), "own_id", "own_tag", "places"), "near-places"), 100_000)
    is_own = texts["doc_id"].eqNullSafe(places["own_id"]) & (texts["tag"] == places["own_tag"])
    sent = texts.join(places, is_own).select("node", "text", "places").mapInArrow(tidy(_send_sets(width, shared)), "hub long, cell long, side int, doc long, set binary")
    sent = sent.repartition(partitions(spark), "hub", "cell").sortWithinPartitions("hub", "cell", "doc", "side")
    links = keep_table(sent.mapInArrow(tidy(_block_links), "u long, v long"), "near-links")
    release(spark)
    # texts of one doc_id are one document
    held = rows.filter("doc_id is not null and node is not null").groupBy("doc_id", "node").agg(F.count("*").alias("k"))
    first = held.groupBy("doc_id").agg(F.min("node").alias("u"), F.max("node").alias("top")).filter("u < top").select(F.col("doc_id").alias("several"), "u")
    same = held.join(first, F.col("doc_id") == F.col("several")).filter("u <> node").select("u", F.col("node").alias("v"))
    parts = keep_table(connected(links.unionByName(same)), "near-parts").withColumnRenamed("node", "member")
    # rows without words must not meet on one null key
    alone = -1 - F.col("row")
    rows = rows.join(parts, F.coalesce("node", alone) == F.col("member"), "left").withColumn("part", F.coalesce("component", "node")).select("row", "doc_id", "tag", "n", "part")
    names = keep_table(rows.filter("part is not null").groupBy("part").agg(F.min("doc_id").alias("least"), F.count("*").alias("rows")).filter("rows > 1"), "near-names")
    rows = rows.join(names.select(F.col("part").alias("named"), "least"), F.coalesce("part", alone) == F.col("named"), "left")
    component = F.when(F.col("named").isNull(), F.col("doc_id")).otherwise(F.col("least"))
    return rows.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), *(["tag", "part"] if tagged else []))


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` with one document of each near-duplicate group, that of the least doc_id; all columns as they were. A group without
    any doc_id keeps the rows of its least text hash."""
    rows = keep_table(near_duplicates(docs, tagged=True), "near-tagged")
    nameless = rows.filter("component_id is null and part is not null").groupBy("part").agg(F.min("tag").alias("least_tag"))
    rows = rows.join(nameless.withColumnRenamed("part", "own_part"), F.col("part") == F.col("own_part"), "left")
    goes = F.when(F.col("component_id").isNotNull(), ~F.col("doc_id").eqNullSafe(F.col("component_id"))).otherwise(F.col("tag") != F.col("least_tag"))
    gone = small(keep_table(rows.filter(goes).select(F.col("doc_id").alias("gone_id"), F.col("tag").alias("gone_tag")).distinct(), "near-gone"))
    tag = F.xxhash64(F.coalesce(docs["text"], F.lit("")))
    return docs.join(gone, docs["doc_id"].cast("long").eqNullSafe(gone["gone_id"]) & (tag == gone["gone_tag"]), "left_anti")


def op5_ngram_join(spark, sf_dir):
    from .common import documents

    return near_duplicates(documents(spark, sf_dir))


#: Sets of shingles, the pairs that share enough of them, and what they reach.
ORACLE = r"""
WITH RECURSIVE wd AS (SELECT CAST(doc_id AS BIGINT) AS doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i : i + 4], ' ')) END) AS f FROM wd),
x AS MATERIALIZED (SELECT doc_id, len(f) AS n, unnest(f) AS m FROM s),
l AS MATERIALIZED (SELECT a.doc_id AS u, b.doc_id AS v FROM x a JOIN x b ON a.m = b.m AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 75 * (a.n + b.n - count(*))),
r AS (SELECT doc_id AS a, doc_id AS b FROM s UNION SELECT r.a, l.v FROM r JOIN l ON r.b = l.u),
c AS (SELECT a, min(b) AS component_id FROM r GROUP BY a)
SELECT doc_id, CAST(len(f) AS BIGINT) AS n_shingles, component_id FROM s JOIN c ON a = doc_id
"""
