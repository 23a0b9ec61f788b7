import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from exemplar.llm.bpe import encode_decode, op3_bpe
from exemplar.llm.wordbpe import Encoder, vocabulary_path

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def tok():
    return Tokenizer.from_file(vocabulary_path())


def digest(tok, text):
    ids = tok.encode(text or "", add_special_tokens=False).ids
    decoded = tok.decode(ids, skip_special_tokens=False)
    return len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(decoded.encode()).hexdigest()


def test_documents_match_the_library(spark, tok):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()
    assert {r[0]: tuple(r[1:]) for r in op3_bpe(spark, SF).collect()} == {i: digest(tok, t) for i, t in docs}


TEXTS = [None, "", " ", "\n\n", "a", "It's we're I'LL 12 3 ,,,;;", "é ́ x y z\u0085q", "<|endoftext|>a <|startoftext|>", "ÀÉÎ ΑΣ ς", "\U0001f600\U0001f601 kein\tTab", "x" * 3000, "ab" * 2000 + " the", "á̧" * 700, "日本語" * 900]


def test_edge_texts(spark, tok):
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(TEXTS)] + [(0, "again", 2)], "doc_id long, text string, ids int")
    got = sorted((r.doc_id, list(r.ids), r.decoded) for r in encode_decode(df).collect())
    want = [(i, e.ids, tok.decode(e.ids, skip_special_tokens=False)) for i, e in [*enumerate(tok.encode(t or "", add_special_tokens=False) for t in TEXTS), (0, tok.encode("again", add_special_tokens=False))]]
    assert got == sorted(want)
    assert encode_decode(df.limit(0)).count() == 0


def test_tree_concatenation_matches_whole_encoding(tok):
    enc, rng = Encoder(long=8, leaf=5), random.Random(3)
    for alphabet in ("ab", "thesingredo", "abcdefghijklmnopqrstuvwxyzé", "aaab", "!?.,'#"):
        for _ in range(150):
            text = "".join(rng.choice(alphabet) for _ in range(rng.randint(9, 200)))
            assert enc.long_piece(text) == tok.encode(text, add_special_tokens=False).ids, text


def test_batches_keep_order(tok):
    texts = ["one two", None, "", "two one one"]
    every, bounds, *_ = Encoder().encode(pa.array(texts))
    assert [every[a:b].tolist() for a, b in zip(bounds, bounds[1:])] == [tok.encode(t or "", add_special_tokens=False).ids for t in texts]


def test_leaves_of_long_texts_join_to_the_whole_encoding(spark, tok):
    rng = random.Random(5)
    words = ["the", "ing", "It's", "ÀÉ", "日本語", "x" * 40, "a,b;c", "12.5", "\n", "<|endoftext|>", "é́", "?!", "#$%", "\u00a0", "\U0001f600"]
    texts = ["".join(rng.choice(words) + rng.choice(["", " ", "", "  "]) for _ in range(rng.randint(1, 60))) for _ in range(150)] + TEXTS
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = {i: tok.encode(t or "", add_special_tokens=False).ids for i, t in enumerate(texts)}
    for tree, leaf in ((0, 1), (10, 7), (40, 30)):
        got = {r.doc_id: (list(r.ids), r.decoded) for r in encode_decode(df, tree=tree, leaf=leaf).collect()}
        assert {i: x for i, (x, _) in got.items()} == want
        assert all(d == tok.decode(want[i], skip_special_tokens=False) for i, (_, d) in got.items())


def test_texts_of_megabytes(spark, tok):
    rng = random.Random(6)
    prose = " ".join("".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(1, 9))) for _ in range(400_000))
    unsplit = "".join(rng.choice("abcdefgh0123") for _ in range(150_000))
    texts = [prose, unsplit, "x" * 300_000, "日本" * 60_000, None]
    rows = [(i, t) for i, t in enumerate(texts)] + [(0, "short"), (None, prose[:50_000])]
    got = sorted((r[0] is None, r[0] or 0, r[1:]) for r in bpe_digests(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == sorted((i is None, i or 0, digest(tok, t)) for i, t in rows)


def bpe_digests(df):
    from exemplar.llm import bpe

    return bpe._run(df, None, True, bpe.TREE, bpe.LEAF)
