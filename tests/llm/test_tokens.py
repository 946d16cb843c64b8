import hashlib
import math
import random
from pathlib import Path

import pytest

from coaccess.llm import bpe, token_counts
from coaccess.llm.trie import UnigramTrie, Vocabulary

tokenizers = pytest.importorskip("tokenizers")

ALPHABET = "aabehnort'sl lé  \n\t12.,!-_{}🙂ß中"


@pytest.fixture(scope="module")
def spec():
    return Path(bpe.default_vocabulary()).read_text()


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(5)
    made = ["".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 80))) for _ in range(3000)]
    return made + ["", "<|endoftext|>", "a<|endoftext|>b <|endoftext|>", "a" * 3000, " " * 500, "the cat's they'll\n\n\n x", "\u0085\u001c x"]


def test_ids_equal_the_library(spec, texts):
    library = tokenizers.Tokenizer.from_file(bpe.default_vocabulary())
    codec = bpe.Codec(spec)
    expected = [e.ids for e in library.encode_batch(texts, add_special_tokens=False)]
    assert codec.encode(texts) == expected
    assert [codec.decode(i) for i in expected] == library.decode_batch(expected, skip_special_tokens=False) == texts


def test_partial_characters_decode_like_the_library(spec):
    library = tokenizers.Tokenizer.from_file(bpe.default_vocabulary())
    codec, rng = bpe.Codec(spec), random.Random(3)
    for _ in range(300):
        ids = [rng.randrange(50257) for _ in range(6)]
        assert codec.decode(ids) == library.decode(ids, skip_special_tokens=False)


def test_round_trip_table(spark):
    long = "word " * 60_000
    rows = [(1, None, 0), (2, "", 0), (3, "tie tie", 0), (3, "tie tie", 0), (4, long, 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, N_TOKENS int")
    got = {r["doc_id"]: r for r in bpe.round_trip(df).collect()}
    none = hashlib.sha256(b"").hexdigest()
    assert got[1]["n_tokens"] == 0 and got[1]["ids_sha256"] == got[2]["ids_sha256"] == got[1]["decoded_sha256"] == none
    assert got[4]["decoded_sha256"] == hashlib.sha256(long.encode()).hexdigest()
    assert bpe.round_trip(df).count() == 5 and bpe.round_trip(df.limit(0)).count() == 0
    back = bpe.decode(bpe.encode(df)).select("doc_id", "decoded").collect()
    assert {r["doc_id"]: r["decoded"] for r in back} == {1: "", 2: "", 3: "tie tie", 4: long}


def brute_count(trie: UnigramTrie, word: bytes) -> int:
    best = [(0.0, 0)] + [(-math.inf, 0)] * len(word)
    for end in range(1, len(word) + 1):
        for start in range(end):
            s = trie.score.get(word[start:end])
            if s is not None:
                cand = (best[start][0] + s, best[start][1] + 1)
                if cand[0] > best[end][0] or (cand[0] == best[end][0] and cand[1] < best[end][1]):
                    best[end] = cand
    return best[-1][1]


def test_unigram_counts_equal_brute_force(spark, spec, texts):
    vocabulary = Vocabulary(spec)
    trie, split = UnigramTrie(vocabulary), vocabulary.splitter()
    sample = [t for t in texts if len(t) < 100][:400] + [None, "", "x<|endoftext|>x"]
    rows = list(enumerate(sample))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_pretokens"], r["n_tokens"]) for r in token_counts.count_tokens(df).collect()}
    for i, t in rows:
        words = split(t or "")
        assert got[i] == (len(words), sum(1 if isinstance(w, tuple) else brute_count(trie, w.encode()) for w in words))
    assert token_counts.count_tokens(df.limit(0)).count() == 0
