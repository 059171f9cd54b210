"""BPE encoding and decoding with forced boundaries.

Two neighbouring bytes that stand inside no token of the vocabulary can never be merged, so a word may be cut
between them. The fragments are encoded independently and their ids concatenated, which gives the ids of the
whole word. Fragments are shorter and repeat more often than words, so their ids are kept in bounded tables.

White space separates words for certain as well: normalisation and pre-tokenisation never look across it, so a
text is encoded stretch by stretch. Special tokens that stand in a text are ids of their own. Decoding joins the
tokens of the ids as the tokenizer file says (this one has no decoder: tokens are joined by blanks).

A null text is an empty text: no ids and an empty decoded text. Rows are independent; other columns of the input
are ignored.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, functions as F

from gramlens.llm.common import texts_of

#: Entries of the young generation of known stretches; as many older ones are kept besides.
TABLE_ENTRIES = 250_000
#: Characters of text that are looked up together, and words that the library encodes in one call.
LOOKUP_CHARS, CALL_WORDS = 1 << 18, 4096
_STRETCH = regex.compile(r"\P{White_Space}+")
#: Characters that Python takes for white space and the tokenizer doesn't.
_SEPARATORS = re.compile("[\x1c-\x1f]")
#: Beyond this character, versions of the Unicode tables may differ; the library's own pre-tokenizer decides there.
_PLAIN = re.compile("[\x21-\u024f]*")


def byte_letters() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, more = [""] * 256, 256
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b] = chr(more)
            more += 1
    return out


class BoundaryBpe:
    """Encoder and decoder for a byte-level BPE tokenizer file whose words may have an end mark."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer, models

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.library = Tokenizer.from_file(path)
        if self.library.decoder is not None:
            raise ValueError("only tokenizers without a decoder are supported")
        model = spec["model"]
        self.mark = model.get("end_of_word_suffix") or ""
        merges = [tuple(m) if not isinstance(m, str) else tuple(m.split(" ")) for m in model["merges"]]
        self.tokens = {i: t for t, i in model["vocab"].items()} | {t["id"]: t["content"] for t in spec["added_tokens"]}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.split_special = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.number = number = {c: b for b, c in enumerate(byte_letters())}
        self.inside = np.zeros((256, 256), bool)
        for token in model["vocab"]:
            body = token.removesuffix(self.mark) if self.mark else token
            codes = [number[c] for c in body if c in number]
            for a, b in zip(codes, codes[1:]):
                self.inside[a, b] = True
        # A tokenizer over single fragments in byte letters: with the end mark for last fragments, without it for the others.
        from tokenizers import pre_tokenizers

        self.last, self.early = Tokenizer(self.library.model), Tokenizer(models.BPE(vocab=model["vocab"], merges=merges))
        for t in (self.last, self.early):
            t.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        self.letters = byte_letters()
        self.word_pattern = regex.compile(next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split"))
        self.young: dict[str, tuple[bytes, str]] = {}
        self.old: dict[str, tuple[bytes, str]] = {}

    def _words(self, stretches: list[str]) -> list[list[bytes]]:
        """The words of each stretch, normalised, as bytes."""
        plain = [s if s.isascii() else None for s in stretches]
        hard = [i for i, s in enumerate(plain) if s is None]
        if hard:
            for i, s in zip(hard, self.library.normalizer.normalize_str(" ".join([stretches[i] for i in hard])).split(" ")):
                plain[i] = s
        out = []
        for i, s in enumerate(plain):
            s = s.lower() if s.isascii() else s
            if s.isalpha() and s.isascii():
                out.append([s.encode()])
            elif _PLAIN.fullmatch(s):
                out.append([w.encode() for w in self.word_pattern.findall(s)])
            else:
                number = self.number
                out.append([bytes(map(number.__getitem__, w)) for w, _ in self.library.pre_tokenizer.pre_tokenize_str(s)])
        return out

    def fragments(self, words: list[bytes]) -> list[list[bytes]]:
        """Every word cut wherever two neighbouring bytes stand together in no token."""
        data = np.frombuffer(b"".join(words), np.uint8)
        if not len(data):
            return [[w] for w in words]
        ends = np.cumsum([len(w) for w in words])
        cut = np.flatnonzero(~self.inside[data[:-1], data[1:]]) + 1
        out = [[w] for w in words]
        which = np.searchsorted(ends, cut, side="right")
        places: dict[int, list[int]] = {}
        for c, w in zip(cut.tolist(), which.tolist()):
            at = c - int(ends[w]) + len(words[w])
            if at:  # otherwise the end of a word
                places.setdefault(w, [0]).append(at)
        for w, at in places.items():
            out[w] = [words[w][x:y] for x, y in zip(at, [*at[1:], len(words[w])])]
        return out

    def _encode_each(self, tokenizer, fragments: list[bytes]) -> list[bytes]:
        """Ids of each fragment, all encoded independently."""
        letters, out = self.letters, []
        for lo in range(0, len(fragments), CALL_WORDS):
            some = fragments[lo:lo + CALL_WORDS]
            said = [f.decode() if f.isalpha() else "".join([letters[b] for b in f]) for f in some]
            e = tokenizer.encode(" ".join(said), add_special_tokens=False)
            ids, word = np.array(e.ids, "<u4"), np.array(e.word_ids)
            edges = np.searchsorted(word, np.arange(len(some) + 1)).tolist()
            raw = ids.tobytes()
            out += [raw[4 * x:4 * y] for x, y in zip(edges, edges[1:])]
        return out

    def _learn(self, stretches: list[str]) -> None:
        """Encode stretches that aren't known."""
        by_stretch = self._words(stretches)
        words = list(dict.fromkeys(w for ws in by_stretch for w in ws))
        cut = self.fragments(words)
        early = list(dict.fromkeys(f for fs in cut for f in fs[:-1]))
        last = list(dict.fromkeys(fs[-1] for fs in cut))
        first = dict(zip(early, self._encode_each(self.early, early)))
        final = dict(zip(last, self._encode_each(self.last, last)))
        ids = {w: b"".join([*(first[f] for f in fs[:-1]), final[fs[-1]]]) for w, fs in zip(words, cut)}
        for s, ws in zip(stretches, by_stretch):
            code = ids[ws[0]] if len(ws) == 1 else b"".join([ids[w] for w in ws])
            self.young[s] = code, self.decode_bytes(code)

    def _know(self, stretches) -> None:
        """Make sure that the table has all of these stretches."""
        if len(self.young) > TABLE_ENTRIES:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        new = []
        for s in set(stretches).difference(young):
            if s in old:
                young[s] = old[s]
            else:
                new.append(s)
        if new:
            self._learn(new)

    def _split(self, text: str) -> tuple[list[str], list[tuple[int, int]]]:
        """Stretches of a text, and the special tokens by the number of stretches before them."""
        if not self.split_special or "<|" not in text:
            return (_STRETCH.findall(text) if _SEPARATORS.search(text) else text.split()), []
        out, special = [], []
        for k, part in enumerate(self.split_special.split(text)):
            if k % 2:
                special.append((len(out), self.special[part]))
            else:
                out += _STRETCH.findall(part)
        return out, special

    def code(self, texts: list[str]) -> list[tuple[bytes, str]]:
        """Ids (little-endian unsigned 32-bit integers) and decoded text of every text."""
        out: list[tuple[bytes, str]] = []
        held, size = [], 0
        for k, text in enumerate(texts):
            held.append(self._split(text))
            size += len(text)
            if size < LOOKUP_CHARS and k + 1 < len(texts):
                continue
            self._know([s for stretches, _ in held for s in stretches])
            for stretches, special in held:
                parts = list(map(self.young.__getitem__, stretches))
                for n, (at, i) in enumerate(special):
                    parts.insert(at + n, (np.array([i], "<u4").tobytes(), self.tokens[i]))
                out.append((b"".join([p for p, _ in parts]), " ".join([d for p, d in parts if p])))
            held, size = [], 0
        return out

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.code([text])[0][0], "<u4").tolist()

    def decode(self, ids) -> str:
        return " ".join([self.tokens[i] for i in ids])

    def decode_bytes(self, ids: bytes) -> str:
        return self.decode(np.frombuffer(ids, "<u4").tolist())


_LOADED: dict[str, BoundaryBpe] = {}


def load(path: str) -> BoundaryBpe:
    if path not in _LOADED:
        _LOADED[path] = BoundaryBpe(path)
    return _LOADED[path]


FORMS = {"digests": "ids_sha256 string, decoded_sha256 string", "whole": "ids array<int>, decoded string", "ids": "ids array<int>, decoded_sha256 string"}


def _coded(path: str, form: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path)
        for batch in batches:
            counts, codes, plain = [], [], []
            for ids, decoded in bpe.code(texts_of(batch, "text")):
                counts.append(len(ids) // 4)
                codes.append(hashlib.sha256(ids).hexdigest() if form == "digests" else np.frombuffer(ids, "<i4"))
                plain.append(decoded if form == "whole" else hashlib.sha256(decoded.encode()).hexdigest())
            made = [pa.array(counts, pa.int64()), pa.array(codes, pa.string() if form == "digests" else pa.list_(pa.int32())), pa.array(plain, pa.string())]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *made], names=["doc_id", "n_tokens", *(f.split()[0] for f in FORMS[form].split(", "))])
    return run


def encode_documents(docs: DataFrame, path: str, form: str = "whole", text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id and n_tokens of every document, with its ids and decoded text or digests of them. No shuffle.

    form: "whole" (ids and decoded), "ids" (ids and decoded_sha256) or "digests" (ids_sha256 and decoded_sha256).
    """
    return docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(
        _coded(path, form), f"doc_id bigint, n_tokens bigint, {FORMS[form]}")
