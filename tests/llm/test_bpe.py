"""Ids and decoded texts against the tokenizers library."""

import hashlib
import random

import numpy as np
from gramlens import _tokenizer_assets
from tokenizers import Tokenizer

from gramlens.llm.bpe import encode_documents, load

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def test_random_texts_equal_the_library():
    bpe, library, rng = load(PATH), Tokenizer.from_file(PATH), random.Random(9)
    parts = ["the", "Tion", "'s", "'LL", "n't", " ", "\n", "\t", "é", "É", "é", "́", "qx", "zqj", "12", "½", "…", "!!", "🙂", "İ", "ß", " ", "\x1c", "\x85", "​", "　", "日本", "<|endoftext|>", "<|startoftext|>", "<|", "ﬁ", "Å", " ", "\x00", "ǅ", "Σ", "ΑΣ"]
    for _ in range(6000):
        text = "".join(rng.choice(parts) for _ in range(rng.randrange(16)))
        ids = library.encode(text, add_special_tokens=False).ids
        assert bpe.encode(text) == ids, repr(text)
        assert bpe.code([text])[0][1] == library.decode(ids, skip_special_tokens=False) == bpe.decode(ids), repr(text)


def test_forced_boundaries_exist():
    bpe = load(PATH)
    assert 0 < bpe.inside.sum() < bpe.inside.size
    cut = bpe.fragments([b"qxzqj", b"the", b"qxzqj"])
    assert cut[0] == cut[2] and len(cut[0]) > 1 and b"".join(cut[0]) == b"qxzqj" and cut[1] == [b"the"]


def test_rows(spark, sf):
    library = Tokenizer.from_file(PATH)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r.doc_id: r for r in encode_documents(docs, PATH, form="digests").collect()}
    for r in docs.collect():
        ids = library.encode(r.text, add_special_tokens=False).ids
        assert got[r.doc_id].n_tokens == len(ids) and got[r.doc_id].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[r.doc_id].decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    odd = spark.createDataFrame([(1, None, 5), (2, "", 5), (None, "a a", 5), (None, "a a", 5)], "doc_id long, text string, ids int")
    assert sorted((r.doc_id or 0, len(r.ids), r.decoded) for r in encode_documents(odd, PATH).collect()) == [(0, 2, "a</w> a</w>"), (0, 2, "a</w> a</w>"), (1, 0, ""), (2, 0, "")]
    assert encode_documents(odd.limit(0), PATH).count() == 0
