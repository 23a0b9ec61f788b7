import random
import re

import numpy as np

from exemplar.llm.token_counts import END, Automaton, automaton, count_pieces, op6_token_counts, vocabulary

WORD = re.compile("[^\x20\x09-\x0d]+")
SF = "/root/testdata/sf0.001"


def greedy(word, vocab, longest):
    at, n = 0, 0
    while at < len(word):
        for k in range(min(longest, len(word) - at), 0, -1):
            if word[at : at + k] in vocab:
                break
        else:
            return 1
        at, n = at + k, n + 1
    return n


def brute(text, vocab, longest):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    return len(words), sum(greedy(w.encode() + bytes([END]), vocab, longest) for w in words)


def test_automaton_against_greedy_matching():
    rng = random.Random(1)
    for _ in range(40):
        pieces = {bytes(rng.choice(b"abc") for _ in range(rng.randint(1, 5))) for _ in range(rng.randint(2, 14))}
        pieces |= {p + bytes([END]) for p in pieces if rng.random() < 0.6}
        words = [bytes(rng.choice(b"abc") for _ in range(rng.randint(0, 12))) for _ in range(60)]
        data = np.frombuffer(b"".join(words), np.uint8)
        ends = np.cumsum([len(w) for w in words])
        got = Automaton(sorted(pieces)).counts(data, ends - [len(w) for w in words], ends)
        assert got.tolist() == [0 if not w else greedy(w + bytes([END]), pieces, 6) for w in words]


def test_documents_and_edges(spark):
    pieces = vocabulary()
    vocab, longest = set(pieces), max(map(len, pieces))
    docs = [tuple(r) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").limit(60).collect()]
    got = {r.doc_id: (r.n_words, r.n_pieces) for r in op6_token_counts(spark, SF).collect()}
    assert len(got) == 200 and all(got[i] == brute(t, vocab, longest) for i, t in docs)
    texts = [None, "", " \n", "A", "é日本\U0001f600 ÀB\tc", "x" * 5000, "the the"]
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)] * 2, "doc_id long, text string, n_pieces int")
    rows = count_pieces(df).collect()
    assert len(rows) == 14 and all((r.n_words, r.n_pieces) == brute(texts[r.doc_id], vocab, longest) for r in rows)
    assert count_pieces(df.limit(0)).count() == 0
    assert len(automaton().keys) > 100_000
