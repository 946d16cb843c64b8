import random

import pytest

from coaccess.llm import ngram_join as nj


def brute(rows):
    """By the contract's words, with plain sets."""
    sets = {}
    for i, text in rows:
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
        words, word = [], ""
        for c in low + " ":
            if c in " \t\n\x0b\x0c\r":
                if word:
                    words.append(word)
                word = ""
            else:
                word += c
        n = len(words)
        sets[i] = {tuple(words[k : k + 5]) for k in range(n - 4)} if n >= 5 else {tuple(words)} if n else set()
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and sets[a] and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (len(sets[i]), find(i)) for i in sets}


def run(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    return {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in nj.similarity_join(df).collect()}


def edited(rng, words, k):
    words = list(words)
    for _ in range(k):
        words[rng.randrange(len(words))] = f"e{rng.randrange(10**6)}"
    return words


@pytest.fixture(scope="module")
def corpus():
    rng = random.Random(9)
    vocabulary = [f"w{i}" for i in range(300)]
    rows, shared = [], [rng.choice(vocabulary) for _ in range(60)]
    for base in range(25):
        words = [rng.choice(vocabulary) for _ in range(rng.choice([3, 5, 6, 8, 12, 20, 40, 63, 64, 65, 130, 300, 700]))]
        if base % 3 == 0:
            words += shared
        rows.append(" ".join(words))
        for k in range(6):
            rows.append(" ".join(edited(rng, words, k * max(1, len(words) // 60))))
        rows.append(" ".join(words[: int(len(words) * 0.8)]))
        rows.append("  ".join(words).upper())
    rows += [None, "", " \t\n", "one", "ONE", "one two", "a b", "a b", "É b", "é b", "x " * 3000, "x " * 4000]
    return list(enumerate(rows))


def test_equals_brute_force(spark, corpus):
    assert run(spark, corpus) == brute(corpus)


def test_pigeonhole_finds_every_linked_pair():
    """A linked pair shares a signature that the larger one looks into, whatever slack it uses."""
    rng = random.Random(2)
    known = nj.WordHashes()
    for _ in range(300):
        words = [f"w{rng.randrange(10**6)}" for _ in range(rng.randint(1, 260))]
        r, s = nj.shingles(" ".join(words), known), nj.shingles(" ".join(edited(rng, words, rng.randint(0, 4))[: rng.randint(int(len(words) * 0.75), len(words)) or 1]), known)
        r, s = (r, s) if len(r) >= len(s) else (s, r)
        both = len(set(r.tolist()) & set(s.tolist()))
        if 100 * both < 75 * (len(r) + len(s) - both):
            continue
        rk, rt, short = nj.signatures(r)
        sk, st, _ = nj.signatures(s)
        assert not short
        targets = {k for k, t in zip(sk.tolist(), st.tolist(), strict=True) if t & nj.TARGET}
        below = 0 if nj.band(len(r)) == nj.band(len(s)) else nj.BELOW
        looks = [(k, t) for k, t in zip(rk.tolist(), rt.tolist(), strict=True) if t & nj.LOOKS and t & nj.BELOW == below]
        hits = sum(k in targets for k, _ in looks)
        slack = max(t >> nj.TAG_BITS for _, t in looks)
        assert hits > slack  # even if the slack goes to hits, one is left


def test_repeated_ids_null_ids_and_empty_table(spark):
    long = " ".join(f"w{i}" for i in range(50))
    rows = [(5, long), (5, "quite other words stand here now"), (9, "quite other words stand here now"), (9, "quite other words stand here now"), (3, long), (None, long)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r["doc_id"] or -1, r["component_id"]) for r in nj.similarity_join(df).collect())
    assert got == [(-1, None), (3, 3), (5, 3), (5, 3), (9, 3), (9, 3)]
    assert nj.similarity_join(df.limit(0)).count() == 0
