"""Piece encoding and decoding: an Aho-Corasick automaton over the pieces drives a one-pass Viterbi search.

The automaton reads a text once; at each position its output links name every piece ending there, and each relaxes that position.
The file was trained by merges, so a piece may follow another only where merging would not have crossed their boundary: a pair is
allowed when merging the two pieces' characters gives those two again. Every prefix then has exactly one allowed path, because merges
away from a boundary never depend on it, and that path is the library's own segmentation; no score has to be compared.
``merges=False`` takes files of piece probabilities instead, where the best-scored path wins and ties keep the longer last piece.

Characters no piece covers become byte pieces. Since no piece has the space mark after another character, nor a line break, texts fall
apart exactly at spaces and line breaks, and a worker remembers the path of a chunk (bounded), so common words are searched once.

Defined cases: null and empty texts have no ids; repeated rows get equal ids; a null doc_id is carried; extra columns are
ignored; an empty table gives an empty result; a text holding the space mark itself decodes to a space there (``lossless`` is false).
"""

from __future__ import annotations

import re

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tidy
from .tokens import slices, worker_store

MARK = "▁"
CHUNKS = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
CACHE_LIMIT = 400_000
PAIR_LIMIT = 300_000


class PieceCoder:
    def __init__(self, path: str):
        import ahocorasick
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        self.pieces = [sp.id_to_piece(i) for i in range(n)]
        plain = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.build([(self.pieces[i], i, sp.get_score(i)) for i in plain], {int(self.pieces[i][1:-1], 16): i for i in range(n) if sp.is_byte(i)}, sp.unk_id(), ahocorasick)

    def build(self, scored, byte_ids, unknown, ahocorasick, merges: bool = True) -> None:
        self.auto = ahocorasick.Automaton()
        for piece, i, score in scored:
            self.auto.add_word(piece, (len(piece), piece, score))
        self.auto.make_automaton()
        self.id_of = {piece: i for piece, i, _ in scored}
        self.covered = {piece for piece, *_ in scored if len(piece) == 1}
        self.score_of = {piece: score for piece, _, score in scored}
        self.byte_ids, self.unknown, self.merges = byte_ids, unknown, merges
        self.value = {i: b for b, i in byte_ids.items()}
        self.unseen = min((s for *_, s in scored), default=0.0) - 10.0
        self.breaks = not any("\n" in piece for piece, *_ in scored)
        self.cache: dict[str, tuple[bytes, bool]] = {}
        self.allowed: dict[tuple[str, str], bool] = {}
        self.made: dict[str, list | None] = {}

    def history(self, piece: str) -> list[tuple[float, str, str]] | None:
        """The merges that make a piece of its characters, neighbours of the best union first, then leftmost: (score, first part,
        last part) after each. None for a piece that merging does not make."""
        known = self.made.get(piece, self)
        if known is not self:
            return known
        parts, score_of, out = list(piece), self.score_of, []
        while len(parts) > 1:
            top, at = None, -1
            for i in range(len(parts) - 1):
                s = score_of.get(parts[i] + parts[i + 1])
                if s is not None and (top is None or s > top):
                    top, at = s, i
            if at < 0:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
            out.append((top, parts[0], parts[-1]))
        self.made[piece] = out = out if len(parts) == 1 else None
        return out

    def may_follow(self, left: str, piece: str) -> bool:
        """Whether merging leaves the boundary between two pieces open; ``left`` is empty at the start.

        Both sides merge as they would alone, the better next merge first; the boundary closes as soon as the union of
        the parts beside it is worth more than either side's next merge."""
        known = self.allowed.get((left, piece))
        if known is not None:
            return known
        a, b = self.history(left) if left else [], self.history(piece)
        known = a is not None and b is not None
        if known and left:
            score_of, i, j, x, y = self.score_of, 0, 0, left[-1], piece[0]
            while True:
                s = score_of.get(x + y)
                next_a, next_b = a[i][0] if i < len(a) else None, b[j][0] if j < len(b) else None
                if s is not None and (next_a is None or s > next_a) and (next_b is None or s >= next_b):
                    known = False
                    break
                if next_a is None and next_b is None:
                    break
                if next_b is None or next_a is not None and next_a >= next_b:
                    x, i = a[i][2], i + 1
                else:
                    y, j = b[j][1], j + 1
        if len(self.allowed) >= PAIR_LIMIT:
            self.allowed.clear()
        self.allowed[left, piece] = known
        return known

    def matches(self, chunk: str):
        """(last place, (length, piece, score)) in order of places, longest first: output links, and characters without a piece."""
        if self.covered.issuperset(chunk):
            return self.auto.iter(chunk)
        found = [(end, -hit[0], hit) for end, hit in self.auto.iter(chunk)]
        found += [(i, -1, (1, c, self.unseen)) for i, c in enumerate(chunk) if c not in self.covered]
        return [(end, hit) for end, _, hit in sorted(found, key=lambda x: x[:2])]

    def path(self, chunk: str) -> list[str]:
        """Pieces of ``chunk`` in order; a character that no piece covers stands for itself."""
        size, allowed = len(chunk), self.allowed
        last = [""] + [None] * size
        if self.merges:
            for end, (n, piece, _) in self.matches(chunk):
                if last[end + 1] is None and (left := last[end + 1 - n]) is not None:
                    ok = allowed.get((left, piece))
                    if ok or ok is None and self.may_follow(left, piece):
                        last[end + 1] = piece
        else:
            best = [0.0] * (size + 1)
            for end, (n, piece, score) in self.matches(chunk):
                s = best[end + 1 - n] + score
                if last[end + 1] is None or s > best[end + 1]:
                    last[end + 1], best[end + 1] = piece, s
        out, at = [], size
        while at:
            out.append(last[at])
            at -= len(last[at])
        return out[::-1]

    def chunk_ids(self, chunk: str) -> tuple[bytes, bool]:
        """Little-endian 32-bit ids of a chunk, and whether they decode to it."""
        import array

        ids: list[int] = []
        of = self.id_of
        for piece in self.path(chunk):
            if piece in of:
                ids.append(of[piece])
            else:
                ids += [self.byte_ids.get(b, self.unknown) for b in piece.encode()]
        raw = array.array("i", ids).tobytes()
        known = raw, self.shown(ids) == chunk
        if len(chunk) <= 48:
            if len(self.cache) >= CACHE_LIMIT:
                self.cache.clear()
            self.cache[chunk] = known
        return known

    def chunks(self, text: str) -> list[str]:
        """The text with its space mark in front, cut where no piece can reach across."""
        out: list[str] = []
        for k, line in enumerate(text.split("\n") if self.breaks else [text]):
            if k:
                out.append("\n")
            if "  " in line or MARK in line or line[:1] == " " or line[-1:] == " " or k == 0 and not line:
                out += CHUNKS.findall(line.replace(" ", MARK) if k else MARK + line.replace(" ", MARK))
                continue
            words = line.split(" ")
            if k and words[0]:
                out.append(words[0])
            out += [MARK + w for w in (words[1:] if k else words)]
        return out

    def encode(self, text: str) -> tuple[bytes, bool]:
        """Little-endian 32-bit ids of a whole text, and whether decoding them gives the text back."""
        if not text:
            return b"", True
        cache, of = self.cache, self.chunk_ids
        found = [cache.get(c) or of(c) for c in self.chunks(text)]
        return b"".join([x[0] for x in found]), MARK not in text and all([x[1] for x in found])

    def shown(self, ids) -> str:
        """The characters of some ids, space marks included."""
        pieces, value = self.pieces, self.value
        if value.keys().isdisjoint(ids):
            return "".join([pieces[i] for i in ids])
        out, run = [], []
        for i in ids:
            if i in value:
                run.append(value[i])
                continue
            if run:
                out.append(bytes(run).decode("utf-8", "replace"))
                run = []
            out.append(pieces[i])
        if run:
            out.append(bytes(run).decode("utf-8", "replace"))
        return "".join(out)

    def decode(self, ids: bytes) -> str:
        import array

        a = array.array("i")
        a.frombytes(ids)
        return self.shown(a).replace(MARK, " ")[1:]


def coder(path: str) -> PieceCoder:
    store = worker_store()
    if ("pieces", path) not in store:
        store["pieces", path] = PieceCoder(path)
    return store["pieces", path]


def _rows(path: str, digest: bool):
    import zlib

    def run(batches):
        for big in batches:
            for b in slices(big, "text"):
                c = coder(path)
                texts = pc.fill_null(b.column("text"), "").to_pylist()
                ids, back = zip(*map(c.encode, texts), strict=True)
                n = pa.array([len(x) // 4 for x in ids], pa.int64())
                same = pa.array(back, pa.bool_())
                what = pa.array([zlib.crc32(x) for x in ids], pa.int64()) if digest else pa.array([[int.from_bytes(x[k : k + 4], "little") for k in range(0, len(x), 4)] for x in ids], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), n, what, same], ["doc_id", "n_ids", "ids_crc32" if digest else "ids", "lossless"])

    return run


def encode_documents(docs: DataFrame, path: str, digest: bool = False) -> DataFrame:
    """doc_id, n_ids, ids (or their ids_crc32 when ``digest``), lossless: whether decoding gives the text back."""
    kind = "ids_crc32 long" if digest else "ids array<int>"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(tidy(_rows(path, digest)), f"doc_id long, n_ids long, {kind}, lossless boolean")


def decode_documents(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id, text from rows with an ``ids`` array."""

    def run(batches):
        import array

        for b in batches:
            c = coder(path)
            texts = [c.decode(array.array("i", x).tobytes()) if x else "" for x in b.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def op7_sentencepiece(spark, sf_dir):
    from recallfirst import _tokenizer_assets

    from .common import documents

    return encode_documents(documents(spark, sf_dir), _tokenizer_assets.path("piece_bpe_32k.model"), digest=True)
