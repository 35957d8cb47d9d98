"""Corpus operators against brute force on a fixture of awkward rows: nulls, empty, white space, ties, repeats, long texts, clashing columns."""

import array
import collections
import hashlib
import random
import re
import string
import zlib

import numpy as np
from recallfirst import _tokenizer_assets
import pyarrow as pa
import pytest
import sentencepiece
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from recallfirst.llm import exact_dedup, line_dedup, ngram_join, packing, pieces, quality_classifier, quality_rules, sharding, suffix_dedup, textstats, token_counts, tokens
from recallfirst.llm.suffix_sort import common_prefixes, suffix_array

W = re.compile(r"[^\x20\x09-\x0D]+")
WHITE = " \t\n\x0b\x0c\r"
CLASH = "doc_id long, text string, n long, kept boolean, keep_id long, gone_id long, gone_chars int, score double, component_id long, text_hash long, sequence_id long, tag int, words int, _st_words int, _st_text string, _ft_words int, _score double, _c_id long, row int"


def texts():
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdeéß") for _ in range(rng.randint(1, 6)))
    base = [" ".join(word() for _ in range(rng.randint(8, 90))) for _ in range(12)]
    line = "A shared line that is longer than forty characters, surely"
    passage = " ".join(word() for _ in range(80))
    out = [None, "", " \t\r\n", "one", "a b c d", "A  b\tC\nd", "é", "é <|endoftext|> it's İ ＡＢ９ \U0001f600"]
    out += base + base[:4] + [b.replace(" ", "  ") for b in base[:3]]
    out += [f"{b}\n  {line.upper()} \n{b[:30]}" for b in base[:7]] + [f"{b} {passage} {b[::-1]}" for b in base[5:10]]
    for b in base[:6]:
        w = b.split()
        w[len(w) // 2] = "changed"
        out.append(" ".join(w))
    out += ["x" * 700, "ab" * 400, "\n" * 300, "same words " * 300, "lone \x1c sep", "tail\n", "# $ % & | < > *" * 20]
    return out


@pytest.fixture(scope="module")
def rows():
    return [(i * 3 % 101, t) for i, t in enumerate(texts())] + [(None, "a b c d"), (7_000_000_000, "x" * 700)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame([(*r, 1, True, 2, 3, 4, 0.5, 5, 6, 7, 8, 9, 10, "w", 11, 0.25, 12, 13) for r in rows], CLASH).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], CLASH)


def sha(b):
    return hashlib.sha256(b if isinstance(b, bytes) else b.encode()).hexdigest()


def lower(s):
    return s.translate({c: c + 32 for c in range(65, 91)})


@pytest.mark.parametrize("parts", [4, 40])
def test_line_dedup(spark, docs, rows, parts):
    spark.conf.set("spark.sql.shuffle.partitions", str(parts))
    try:
        got = {(r["doc_id"], r["n_lines"], r["n_dropped"], sha(r["kept"])) for r in line_dedup.drop_repeated_lines(docs, 40, 5).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    held = collections.defaultdict(set)
    for i, t in rows:
        for x in (t or "").split("\n"):
            if len(x.strip(WHITE)) >= 40:
                held[lower(x.strip(WHITE))].add(-1 if i is None else i)
    want = set()
    for i, t in rows:
        lines = (t or "").split("\n")
        keep = [x for x in lines if len(held[lower(x.strip(WHITE))]) < 5 or i == max(held[lower(x.strip(WHITE))])]
        want.add((i, len(lines), len(lines) - len(keep), sha("\n".join(keep))))
    assert got == want


def test_line_dedup_splits_a_hot_line(spark):
    line = "this very frequent line is longer than forty characters"
    d = spark.createDataFrame([(i, f"{line}\nown {i}\n{line}") for i in range(3000)], "doc_id long, text string")
    got = line_dedup.drop_repeated_lines(d).groupBy("n_dropped").agg(F.count("*").alias("n"), F.max("doc_id").alias("m")).collect()
    assert {r["n_dropped"]: r["n"] for r in got} == {0: 1, 2: 2999}
    assert next(r["m"] for r in got if r["n_dropped"] == 0) == 2999


def test_exact_dedup(docs, rows):
    normal = lambda t: re.sub(r"[\x20\x09-\x0D]", "", t or "")
    groups = collections.defaultdict(list)
    for i, t in rows:
        groups[normal(t)].append((-len(t or ""), i is None, i))
    got = exact_dedup.exact_dedup(docs, digests=True).collect()
    assert len(got) == len(rows)
    for r in got:
        text = next(normal(t) for i, t in rows if i == r["doc_id"])
        best = min(groups[text])
        assert (r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) == (best[2], len(groups[text]), r["doc_id"] == best[2], sha(text))
    stays = {r["doc_id"] for r in exact_dedup.keep_first_copies(docs).collect()}
    assert stays == {min(g)[2] for g in groups.values()}


def test_one_row_of_each_text_stays_whatever_the_ids(spark):
    """Null and repeated doc_ids: clean texts of a copy's length stay, rows repeating doc_id and text leave one."""
    copy, clean = "c" * 500, ["p" * 500, "q" * 500]
    data = [(1, copy, 0), (None, copy, 1), *((None, t, 2) for t in clean), (None, "null twice", 3), (None, "null twice", 4), (7, "r " * 200, 5), (7, "r " * 200, 5), (7, "r\t" * 200, 6), (7, "s" * 400, 7), (3, "r " * 200, 8), (9, None, 9), (9, "", 9)]
    docs = spark.createDataFrame(data, "doc_id long, text string, tag int").repartition(3)
    got = sorted(((r["text"] or "", r["doc_id"], r["tag"]) for r in exact_dedup.keep_first_copies(docs).collect()), key=str)
    want = [(copy, 1, 0), *((t, None, 2) for t in clean), ("null twice", None, 3), ("r " * 200, 3, 8), ("s" * 400, 7, 7), ("", 9, 9)]
    assert got == sorted(want, key=str)
    twice = docs.filter("tag = 5")
    assert [tuple(r) for r in exact_dedup.keep_first_copies(twice).collect()] == [(7, "r " * 200, 5)]
    assert exact_dedup.keep_first_copies(twice).columns == docs.columns


def test_exactly_one_of_repeated_rows_is_kept(spark):
    data = [(3, "a b"), (3, "a b"), (3, "a b"), (4, "ab"), (None, "q"), (None, "q"), (5, "z"), (5, "z z")]
    got = exact_dedup.exact_dedup(spark.createDataFrame(data, "doc_id long, text string"), digests=True)
    rows = sorted(((r["doc_id"], r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in got.collect()), key=str)
    want = [(3, 3, 4, True, sha("ab")), *[(3, 3, 4, False, sha("ab"))] * 2, (4, 3, 4, False, sha("ab")), (None, None, 2, True, sha("q")), (None, None, 2, False, sha("q")), (5, 5, 1, True, sha("z")), (5, 5, 1, True, sha("zz"))]
    assert rows == sorted(want, key=str)


def test_length_alone_removes_rows_before_any_hash(spark, docs):
    """Rows of a length of their own get no full hash."""
    data = [(i, "x" * (i + 1)) for i in range(50)] + [(100, "y" * 7), (101, "y" * 7)]
    prints = exact_dedup.fingerprints(spark.createDataFrame(data, "doc_id long, text string"), originals=True)
    assert {r["doc_id"] for r in prints.filter("sha is not null").collect()} <= {6, 100, 101}
    assert {100, 101} <= {r["doc_id"] for r in prints.filter("sha is not null").collect()}


def test_stats(docs, rows):
    got = {r["row"]["doc_id"]: r for r in textstats.with_stats(docs).collect()}
    for i, t in rows:
        w, windows, covered = W.findall(t or ""), collections.defaultdict(list), set()
        for k in range(len(w) - 2):
            windows[tuple(w[k : k + 3])].append(k)
        for p in windows.values():
            if len(p) > 1:
                covered |= {k + j for k in p for j in range(3)}
        lines = [x for x in (t or "").split("\n") if x.strip(WHITE)]
        want = (len(w), sum(map(len, w)), len(re.findall("[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(covered))
        assert tuple(got[i][f"_st_{k}"] for k in textstats.COUNTS[:5]) == want


def labelled_corpus(spark):
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 8)))
    docs, labels = [], []
    for i in range(600):
        w = [word() for _ in range(rng.randint(60, 120))]
        bad = i % 4 == 0
        if bad:
            w = [x.upper() + "!!" for x in w] if i % 8 else [x + rng.choice(["###", "$$$"]) for x in w]
        docs.append((i, " ".join(w)))
        labels.append((i, 0 if bad else 1, 0))
    return spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_quality_rules_and_classifier_learn_junk(spark):
    docs, labels = labelled_corpus(spark)
    got, rules = quality_rules.quality_rules(docs, labels)
    assert rules
    wrong = got.filter(F.col("_kept") != (F.col("row.doc_id") % 4 != 0)).count()
    assert wrong <= 12
    scored = quality_classifier.scored(docs, quality_classifier.train(docs, labels)).filter(quality_classifier.in_held_out(F.col("row.doc_id")))
    assert scored.count() > 60
    assert scored.filter((F.col("score") >= 0.3) != (F.col("row.doc_id") % 4 != 0)).count() <= 3


def test_compiled_ensemble_equals_python(spark):
    docs, labels = labelled_corpus(spark)
    model = quality_classifier.train(docs, labels)
    rows = quality_classifier.with_features(quality_classifier.with_stats(docs)).withColumn("s", model.column()).collect()
    x = np.array([[r[f"_ft_{k}"] for k in quality_classifier.NAMES] for r in rows], float)
    assert np.allclose(model.predict(x), [r["s"] for r in rows])


def test_quality_without_labels_keeps(spark, docs, empty):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got, rules = quality_rules.quality_rules(docs, none)
    assert not rules and got.filter("_kept = _base").count() == 0
    assert {r["score"] for r in quality_classifier.scored(docs, quality_classifier.train(docs, none)).collect()} == {0.5}


def test_suffix_array_and_prefixes():
    rng = np.random.default_rng(1)
    for n in (1, 2, 3, 10, 500):
        for letters in (1, 2, 4, 200):
            t = rng.integers(0, letters, n).astype(np.uint8)
            raw, order = t.tobytes(), suffix_array(t, n + 1)
            assert order.tolist() == sorted(range(n), key=lambda i: raw[i:])
            got = common_prefixes(t, order, 60)
            for i in range(1, n):
                a, b = raw[order[i - 1] :], raw[order[i] :]
                assert got[i] == min(60, next((k for k in range(min(len(a), len(b))) if a[k] != b[k]), min(len(a), len(b))))


@pytest.mark.parametrize("limit", [2_000, 2])
def test_suffix_dedup(docs, rows, limit):
    count = collections.Counter(b[i : i + 200] for _, t in rows for b in [(t or "").encode()] for i in range(len(b) - 199))
    want = collections.Counter()
    for i, t in rows:
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - 199):
            if count[b[k : k + 200]] > 1:
                gone[k : k + 200] = True
        spans = int((np.diff(np.concatenate([[0], gone.astype(np.int8)])) == 1).sum())
        want[i, len(b), int(gone.sum()), spans, bytes(np.frombuffer(b, np.uint8)[~gone])] += 1
    got = collections.Counter((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) for r in suffix_dedup.remove_repeats(docs, 200, limit).collect())
    assert got == want
    assert sum(k[2] for k in want) > 0
    cut = suffix_dedup.cut_repeats(docs)
    assert cut.columns == docs.columns
    assert {(r["doc_id"], r["text"]) for r in cut.collect()} == {(i, next(t for j, t in rows if j == i) if not n else k.decode("utf-8", "ignore")) for (i, _, n, _, k) in want}


def test_runs_that_follow_themselves_are_one_row(spark, monkeypatch):
    """Periodic passages name one anchor every period; they bring their stretches back in a few rows, and all of it is cut."""
    rng = random.Random(6)
    own = lambda n: "".join(rng.choices(string.ascii_lowercase, k=n))
    texts = [own(150 + i) + "Is onhe. " * 200 + own(300) for i in range(30)] + [own(400) + "eröau " * 150, own(500)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    made, keep = {}, suffix_dedup.keep_table

    def kept(df, label):
        made[label] = keep(df, label)
        return made[label]

    monkeypatch.setattr(suffix_dedup, "keep_table", kept)
    assert suffix_dedup.repeated_stretches(docs).count() <= 12 * 30
    assert made["suffix-met"].count() <= 12 * 30 and made["suffix-met"].agg(F.sum("times")).first()[0] > 150 * 30
    raw = [t.encode() for t in texts]
    count = collections.Counter(b[k : k + 200] for b in raw for k in range(len(b) - 199))
    for r in suffix_dedup.remove_repeats(docs).collect():
        b, gone = raw[r["doc_id"]], np.zeros(len(raw[r["doc_id"]]), bool)
        for k in range(len(b) - 199):
            if count[b[k : k + 200]] > 1:
                gone[k : k + 200] = True
        assert bytes(r["kept"]) == bytes(np.frombuffer(b, np.uint8)[~gone])


def test_windows_of_split_anchors_are_told_in_groups():
    """A passage after 40 different openings: one block tells a sixteenth of its windows as groups, equal windows under equal fingerprints."""
    rng, passage = random.Random(5), bytes(random.Random(4).choices(range(97, 123), k=400))
    texts = [bytes(rng.choices(range(97, 123), k=400)) + passage for _ in range(40)]
    raw = b"".join(texts)
    ends = np.cumsum([len(t) for t in texts])
    owner, s0, s1, anchor, at = suffix_dedup.runs_of(np.frombuffer(raw, np.uint8), ends - 800, ends, 200, tokens.worker_store())
    runs = [(int(a), raw[i : j + 200]) for a, i, j in zip(anchor, s0, s1)]
    assert suffix_dedup.anchor_places([r for _, r in runs], 200, tokens.worker_store()) == (at - s0).tolist()
    alike = collections.Counter(a for a, _ in runs)
    runs = [(a, int(i) % 2, i, 0, 1, True, r) for i, (a, r) in enumerate(runs) if alike[a] == 40]
    cores, windows = collections.defaultdict(set), collections.defaultdict(set)
    for block in (0, 1):
        batch = pa.RecordBatch.from_pylist([dict(zip(("anchor", "block", "c1", "c2", "n", "split", "raw"), r)) for r in sorted(runs) if r[1] == block])
        for b in suffix_dedup._sorted_blocks(200)(iter([batch])):
            for r in b.to_pylist():
                assert r["block"] == block
                assert len(r["prints"]) * 16 <= sum(len(p["windows"]) for p in r["prints"]) + 32 * 16
                for p in r["prints"]:
                    cores[r["anchor"], p["core"]].add(block)
                    for w in p["windows"]:
                        windows[r["anchor"], w["print"]].add((block, p["core"]))
    both = {k: v for k, v in windows.items() if len({b for b, _ in v}) > 1}
    assert both and all(len({c for _, c in v}) == 1 for v in both.values())
    assert all(len(cores[k[0], next(iter(v))[1]]) > 1 for k, v in both.items())


@pytest.mark.parametrize("hot,limit", [(20, 1500), (0, 3)])
def test_ngram_join(docs, rows, hot, limit, monkeypatch):
    monkeypatch.setattr(ngram_join, "HOT_CLASS", hot)
    sets = []
    for i, t in rows:
        w = W.findall(lower(t or ""))
        sets.append((i, {tuple(w)} if 0 < len(w) < 5 else {tuple(w[k : k + 5]) for k in range(len(w) - 4)}))
    low = near_components(sets)
    got = ngram_join.near_duplicates(docs, block_limit=limit).collect()
    assert len(got) == len(rows)
    assert collections.Counter((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got) == collections.Counter((i, len(s), m) for (i, s), m in zip(sets, low, strict=True))
    kept = {r["doc_id"] for r in ngram_join.keep_one_of_each(docs).collect()}
    assert kept == {i for (i, _), m in zip(sets, low, strict=True) if i == m}


def near_components(sets):
    """Least doc_id of every row's component: rows link by similarity or by an equal doc_id."""
    part = list(range(len(sets)))

    def find(x):
        while part[x] != x:
            x = part[x]
        return x

    for x, (i, a) in enumerate(sets):
        for y, (j, b) in enumerate(sets[:x]):
            if a and b and (100 * len(a & b) >= 75 * len(a | b) or i is not None and i == j):
                part[find(x)] = find(y)
    ids = collections.defaultdict(list)
    for x, (i, _) in enumerate(sets):
        ids[find(x)].append(i)
    return [min((i for i in ids[find(x)] if i is not None), default=None) for x in range(len(sets))]


def test_repeated_and_null_ids_lose_no_link(spark):
    """Rows (3, A) (5, A) (5, B) (7, near B): all linked through document 5; near texts without ids bridge and are dropped."""
    rng = random.Random(8)
    words = lambda n: [f"w{rng.randint(0, 10**6)}" for _ in range(n)]
    a, b, c = words(60), words(60), words(60)

    def change(w, k):
        return " ".join([*w[:k], "other", *w[k + 1 :]])

    rows = [(3, " ".join(a)), (5, " ".join(a)), (5, " ".join(b)), (7, change(b, 30)), (None, " ".join(c)), (None, change(c, 20)), (9, ""), (9, ""), (8, None)]
    d = spark.createDataFrame([*rows, *rows[:4]], "doc_id long, text string").repartition(3)
    got = collections.Counter((r["doc_id"], r["component_id"]) for r in ngram_join.near_duplicates(d).collect())
    assert got == collections.Counter({(3, 3): 2, (5, 3): 4, (7, 3): 2, (None, None): 2, (9, 9): 2, (8, 8): 1})
    kept = collections.Counter(r["doc_id"] for r in ngram_join.keep_one_of_each(d).collect())
    assert kept == collections.Counter({3: 2, None: 1, 9: 2, 8: 1})


def test_large_near_group_is_linked_without_all_pairs(spark):
    rng = random.Random(1)
    base = [f"w{rng.randint(0, 10**6)}" for _ in range(80)]
    rows = []
    for i in range(300):
        w = list(base)
        w[rng.randrange(80)] = f"e{i}"
        rows.append((i, " ".join(w)))
    got = ngram_join.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), block_limit=100).collect()
    assert {r["component_id"] for r in got} == {0}


@pytest.mark.parametrize("law", ["rows", "bytes", "key"])
def test_sharding(docs, rows, law):
    got = sharding.shard(docs, 16, law).collect()
    assert sorted((r["doc_id"] or -1, r["size"], r["text_crc32"]) for r in got) == sorted((i or -1, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in rows)
    by = collections.defaultdict(list)
    for r in got:
        by[r["shard"]].append(r)
    for s in by.values():
        assert sorted(r["slot"] for r in s) == list(range(len(s)))
    n = [len(by[s]) for s in range(16)]
    if law == "rows":
        assert max(n) - min(n) <= 1
    if law == "key":
        assert all(r["grown_shard"] in (r["shard"], 16) for r in got)
        one = {r["doc_id"]: r["shard"] for r in got}
        assert all(one[r["doc_id"]] == r["shard"] for r in got)


def test_ring_plan_overflows_clockwise():
    points = sharding.ring(4, 8)
    counts = {i: 10 for i in range(len(points))}
    stretches = sharding.plan(points, counts, [80] * 4)
    assert sum(b - a + 1 for _, a, b, _, _ in stretches) == 320
    own = sum(b - a + 1 for arc, a, b, s, _ in stretches if points[arc][1] == s)
    assert own > 200  # most rows stay with their arc's owner
    assert set(p for p in sharding.ring(4, 8)) <= set(sharding.ring(5, 8))


def test_token_counts_and_packing(docs, rows):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    ids = [(i, lib.encode(t or "", add_special_tokens=False).ids) for i, t in rows]
    got = collections.Counter((r["doc_id"], r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts.token_counts(docs, path, 100).collect())
    assert got == collections.Counter((i, len((t or "").encode()), len(x), len(x) > 100) for (i, t), (_, x) in zip(rows, ids, strict=True))
    rare = token_counts.token_counts(docs, path, 100, most_common=3)
    assert collections.Counter((r["doc_id"], r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in rare.collect()) == got
    words = {r["word"]: (r["uses"], r["pieces"]) for r in token_counts.vocabulary(docs, path).collect()}
    seen = collections.Counter(w for _, t in rows for w in W.findall(t or ""))
    assert {w: n for w, (n, _) in words.items()} == {w: n for w, n in seen.items() if len(w.encode()) <= 256}
    assert all(p == len(lib.encode(w, add_special_tokens=False).ids) for w, (_, p) in words.items())
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for other, count in (("byte_bpe_50k.json", lambda t: len(plain.encode(t, add_special_tokens=False).ids)), ("piece_bpe_32k.model", lambda t: len(sp.encode(t)))):
        of = token_counts.token_counts(docs, _tokenizer_assets.path(other)).collect()
        assert collections.Counter((r["doc_id"], r["n_tokens"]) for r in of) == collections.Counter((i, count(t or "")) for i, t in rows)
    packed = packing.pack(docs, path, capacity=64).collect()
    want = collections.Counter()
    for i, x in ids:
        x = [*x, 1]
        for k in range(0, len(x), 64):
            part = x[k : k + 64]
            want[i, k // 64, k, len(part), zlib.crc32(array.array("I", part).tobytes())] += 1
    assert collections.Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in packed) == want
    by = collections.defaultdict(list)
    for r in packed:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for s in by.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 64
    assert len(by) <= 1.1 * sum(r["length"] for r in packed) / 64 + 1


def test_piece_ids_are_the_librarys_and_lossless(docs, rows):
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    coder = pieces.PieceCoder(path)
    rng = random.Random(6)
    odd = ["a  b", "  lead", "tail ", "x\n\ny", "\n", " ", "a\r\n b", "\t\t", "   ", "\x00", "<s> </s> <0x41> <unk>", "\u2581", "a\u2581b", "日本語 テキスト", "e\u0301"]
    odd += ["".join(rng.choice("ab cd\nE.,!é😀") for _ in range(rng.randint(1, 60))) for _ in range(400)]
    for t in odd + [t for _, t in rows if t]:
        assert array.array("i", coder.encode(t)[0]).tolist() == sp.encode(t), t
    enc = pieces.encode_documents(docs, path)
    assert enc.filter("not lossless").count() == 0
    assert collections.Counter((r["doc_id"], tuple(r["ids"])) for r in enc.collect()) == collections.Counter((i, tuple(sp.encode(t or ""))) for i, t in rows)
    assert collections.Counter((r["doc_id"], r["text"]) for r in pieces.decode_documents(enc, path).collect()) == collections.Counter((i, t or "") for i, t in rows)
    digest = pieces.encode_documents(docs, path, digest=True).collect()
    assert collections.Counter((r["doc_id"], r["ids_crc32"]) for r in digest) == collections.Counter((i, zlib.crc32(array.array("i", sp.encode(t or "")).tobytes())) for i, t in rows)
    assert not coder.encode("a\u2581b")[1]


def test_best_scored_path_equals_a_probability_model():
    """Without merges the best-scored path wins, as in a model of piece probabilities."""
    import ahocorasick
    from tokenizers import models

    rng = random.Random(3)
    vocab = sorted({"".join(rng.choice("abc") for _ in range(rng.randint(1, 4))) for _ in range(60)} | set("abc"))
    scored = [(p, i, -1 - rng.random() * len(p)) for i, p in enumerate(vocab)]
    coder = pieces.PieceCoder.__new__(pieces.PieceCoder)
    coder.build(scored, {}, 0, ahocorasick, merges=False)
    lib = models.Unigram([("?", -50.0), *((p, s) for p, _, s in scored)], 0, False)
    for _ in range(300):
        t = "".join(rng.choice("abc") for _ in range(rng.randint(1, 40)))
        assert coder.path(t) == [x.value for x in lib.tokenize(t)]


def test_empty_tables(spark, empty):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    for df in (
        line_dedup.drop_repeated_lines(empty), exact_dedup.exact_dedup(empty), exact_dedup.keep_first_copies(empty), suffix_dedup.remove_repeats(empty), suffix_dedup.cut_repeats(empty), ngram_join.near_duplicates(empty),
        ngram_join.keep_one_of_each(empty), sharding.shard(empty), token_counts.token_counts(empty, path), packing.pack(empty, path), pieces.encode_documents(empty, _tokenizer_assets.path("piece_bpe_32k.model")),
    ):
        assert df.count() == 0


def test_most_used_words_are_cut_by_their_uses(spark):
    from recallfirst.llm.token_counts import most_used

    uses = [5000, 3000, 1500, 7, 7, 7, 2, 1]
    of = {f"w{i}": n for i, n in enumerate(uses)}
    words = spark.createDataFrame([(w, n, 1) for w, n in of.items()], "word string, uses long, pieces long")
    for bound in (0, 1, 3, 4, 6, 7, 8, 20):
        assert sorted((of[r[0]] for r in most_used(words, bound)), reverse=True) == uses[:bound]
    assert most_used(words.limit(0), 5) == []


def test_words_are_cut_and_joined_without_a_loop():
    path = _tokenizer_assets.path("word_bpe_49k.json")
    words = ["", "Word", "word.", "don't", "'s", "'", "a'", "ÀÿÉ,", "x1", "12", "×", "...", "<|endoftext|>", "a<|startoftext|>b", "İstanbul", "e\u0301te", "日本", "naïve?!", "A_b", "Ǆ"]
    plain, tok = Tokenizer.from_file(path), tokens.WordTokens(path)
    for _ in range(2):
        got = tok.of_array(pa.array(words)).to_pylist()
        assert [list(np.frombuffer(x, np.uint32)) for x in got] == [plain.encode(w, add_special_tokens=False).ids for w in words]
    assert tok.of_array(pa.array([], pa.string())).to_pylist() == []
    asked = []
    tok._pre_token = lambda s: asked.append(s) or b""
    tok.pre.clear()
    tok.of_array(pa.array(["Un", "un", "un.", "UN,"]))
    assert sorted(asked) == [",", ".", "un"]
