"""Token ids of whole texts by public tokenizer files, as the files' own libraries give them.

For tokenizers that drop white space and cut text by one pattern, no token spans white space, so a text's ids are the
ids of its white-space-separated words in order (tests hold this against the library on whole texts). Words are found
and made distinct by Arrow's vectorised kernels; each distinct word of a batch is looked up once, and a worker asks the
library's model once per distinct pre-token it has not met. Caches are bounded and only save work. Other tokenizers
are asked for whole texts.
"""

from __future__ import annotations

import json
import re
import sys
import types

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: The cutting pattern and the normaliser steps of the word-end tokenizer file.
WORD_END_PATTERN = "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"
WORD_END_STEPS = ["NFC", "Replace", "Lowercase"]
#: Words of printable ASCII and Latin-1 letters: for these the normaliser is ``lower`` and letters are known.
_PLAIN = re.compile("[!-~À-ÖØ-öø-ÿ]*")
_CUT = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^a-z0-9ß-öø-ÿ]+")
#: Letters, then signs: at most two pre-tokens, which a vectorised kernel finds.
_ENDED = "^(?P<a>[A-Za-zÀ-ÖØ-öø-ÿ]*)(?P<b>[!-/:-@\\[-`{-~]*)$"
CACHE_LIMIT = 100_000
SLICE_BYTES = 8 << 20


def worker_store() -> dict:
    """A dictionary that lives as long as the worker process."""
    return sys.modules.setdefault("_worker_store", types.ModuleType("_worker_store")).__dict__.setdefault("kept", {})


def byte_letters() -> list[str]:
    """The usual printable stand-in for each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, extra = {b: chr(b) for b in shown}, 256
    for b in range(256):
        if b not in out:
            out[b] = chr(extra)
            extra += 1
    return [out[b] for b in range(256)]


class WordTokens:
    """Ids of words and texts, each as little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        conf = json.load(open(path, encoding="utf-8"))
        self.whole = Tokenizer.from_file(path)
        steps = [s["type"] for s in ((conf.get("normalizer") or {}).get("normalizers") or [])]
        cut = [p.get("pattern", {}).get("Regex") for p in ((conf.get("pre_tokenizer") or {}).get("pretokenizers") or [])]
        self.by_word = steps == WORD_END_STEPS and cut[:1] == [WORD_END_PATTERN]
        self.marks = [t["content"] for t in conf.get("added_tokens", [])]
        self.letters = dict(enumerate(byte_letters()))
        self.pre: dict[str, bytes] = {}
        self.words: dict[str, bytes] = {}

    def _encode(self, texts: list[str]) -> list[bytes]:
        import array

        return [array.array("I", e.ids).tobytes() for e in self.whole.encode_batch_fast(texts, add_special_tokens=False)]

    def _pre_token(self, s: str) -> bytes:
        import array

        mapped = s if s.isascii() else s.encode().decode("latin-1").translate(self.letters)
        out = self.pre[s] = array.array("I", [t.id for t in self.whole.model.tokenize(mapped)]).tobytes()
        return out

    def of_words(self, words: list[str]) -> list[bytes]:
        """Ids of each of some distinct words."""
        if len(self.pre) > CACHE_LIMIT:
            self.pre.clear()
        if len(self.words) > CACHE_LIMIT:
            self.words.clear()
        out, rest, pre = [b""] * len(words), [], self.pre
        for i, w in enumerate(words):
            if _PLAIN.fullmatch(w) and "<|" not in w and not (len(self.marks) > 2 and any(m in w for m in self.marks)):
                out[i] = b"".join([pre[p] if p in pre else self._pre_token(p) for p in _CUT.findall(w.lower())])
            elif w in self.words:
                out[i] = self.words[w]
            else:
                rest.append(i)
        for i, ids in zip(rest, self._encode([words[i] for i in rest]), strict=True):
            out[i] = self.words[words[i]] = ids
        return out

    def of_array(self, words: pa.Array) -> pa.Array:
        """The same for an array of distinct words: those of letters and then signs are cut and joined without a loop, and each of their
        distinct pre-tokens is asked for once."""
        if len(self.pre) > CACHE_LIMIT:
            self.pre.clear()
        ended = pc.extract_regex(words, _ENDED)
        odd = pc.or_(pc.is_null(ended), pc.match_substring(words, "<|"))
        for m in self.marks[2:]:
            odd = pc.or_(odd, pc.match_substring(words, m))
        rest = np.flatnonzero(odd.to_numpy(zero_copy_only=False))
        both = []
        for part in ("a", "b"):
            cut = pc.utf8_lower(pc.if_else(odd, "", pc.struct_field(ended, part))).dictionary_encode()
            pre = self.pre
            ids = [pre[p] if p in pre else self._pre_token(p) if p else b"" for p in cut.dictionary.to_pylist()]
            both.append(pa.array(ids, pa.large_binary()).take(cut.indices))
        out = pc.binary_join_element_wise(*both, pa.scalar(b"", pa.large_binary()))
        if len(rest):
            found = self.of_words(words.take(pa.array(rest)).to_pylist())
            out = pc.replace_with_mask(out, odd, pa.array(found, pa.large_binary()))
        return out


def tokenizer(path: str) -> WordTokens:
    store = worker_store()
    if path not in store:
        store[path] = WordTokens(path)
    return store[path]


def slices(batch: pa.RecordBatch, column: str, limit: int = SLICE_BYTES):
    """Parts of a batch with about ``limit`` bytes of text each; a longer text comes alone."""
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist()
    start = held = 0
    for i, n in enumerate(sizes):
        if held and held + n > limit:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n
    if start < len(sizes):
        yield batch.slice(start)


def distinct_words(texts: pa.Array) -> tuple[pa.Array, pa.Array, list[int]]:
    """Distinct words, each word's index among them, and each text's first word (one more at the end)."""
    lists = pc.ascii_split_whitespace(texts)
    flat = lists.flatten().dictionary_encode()
    first = lists.offsets.to_pylist()
    return flat.dictionary, flat.indices, [x - first[0] for x in first]
