import hashlib
import math
import re
from collections import Counter

import xxhash

from coaccess.llm import order_minhash as om


def spark_hash(*values):
    """Spark's xxhash64 of longs, strings or arrays of longs: seed 42, chained."""
    h = 42
    for v in values:
        for x in v if isinstance(v, list) else [v]:
            raw = x.encode() if isinstance(x, str) else (x & (2**64 - 1)).to_bytes(8, "little")
            h = xxhash.xxh64_intdigest(raw, h)
    return h


def brute(text):
    """The definition, with dictionaries instead of packed sorts."""
    tokens = re.findall(r"[一-鿿]|[^\s一-鿿]{1,16}", text, re.A)
    if not tokens:
        return []
    if len(tokens) < om.K:
        kmers = [spark_hash(" ".join(tokens))]
    else:
        kmers = [spark_hash(*tokens[i : i + om.K]) for i in range(len(tokens) - om.K + 1)]
    low, seen, bins = (lambda n: (1 << n) - 1), Counter(), {}
    rounds = 1 if len(kmers) >= om.FULL else min(64, 2 ** math.ceil(math.log2(om.FULL / len(kmers))))
    for pos, k in enumerate(k & low(om.KMER) for k in kmers):
        seen[k] += 1
        for n in range(rounds):
            h = xxhash.xxh64_intdigest(seen[k].to_bytes(4, "little"), spark_hash(k))
            if n:
                h = xxhash.xxh64_intdigest(n.to_bytes(4, "little"), h)
            bins.setdefault(h >> om.REST & low(om.BIN), []).append((n << om.REST | h & low(om.REST), pos))
    out = []
    for b in sorted(bins):
        chosen = sorted(sorted(bins[b])[: om.KEPT], key=lambda c: (c[1], c[0]))
        out.append(b << om.TUPLE | spark_hash([c[0] for c in chosen]) & low(om.TUPLE))
    return out


def as_text(signature):
    return "".join(f"{v:08X}" for v in signature)


def like(a, b):
    bins = {v >> om.TUPLE for v in a} | {v >> om.TUPLE for v in b}
    return len(set(a) & set(b)) / len(bins) if bins else 1.0


TEXTS = ["", None, "one", "a b a b a b a b", "the cat sat on the mat and the cat ran", "中文字 mixed 中文字", "x" * 50_000, "w " * 30_000, "the cat sat on the mat and the cat ran", "🙂 é b"]


def test_equals_brute_force(spark):
    rows = [(3 * i, t) for i, t in enumerate(TEXTS)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r for r in om.fingerprints_with_edits(df).collect()}
    assert len(got) == len(rows)
    texts = [t or "" for t in TEXTS]
    for i, t in enumerate(texts):
        nxt, n = texts[(i + 1) % len(texts)], len(t)
        edited = t[: n - n // 2] + nxt[: n // 2]
        r = got[3 * i]
        assert r["n_chars"] == n and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert r["fingerprint"] == as_text(brute(t)) and r["edited_fingerprint"] == as_text(brute(edited))
        assert r["near_edited"] == like(brute(t), brute(edited)) and r["near_next"] == like(brute(t), brute(nxt))


def test_order_matters(spark):
    words = [f"w{i}" for i in range(400)]
    moved = words[200:] + words[:200]
    df = spark.createDataFrame([(1, " ".join(words)), (2, " ".join(moved))], "doc_id long, text string")
    near = om.fingerprints_with_edits(df).where("doc_id = 1").first()["near_next"]
    assert near < 0.8  # nearly the same set of pairs, in another order


def test_moves_in_short_texts_are_seen(spark):
    """Halves swapped in texts of 20, 50 and 100 tokens: nearly the same set of pairs, in another order."""
    rows, names = [], {}
    for n in (20, 50, 100):
        for trial in range(10):
            words = [f"w{trial}x{i}" for i in range(n)]
            for text in (words, words[n // 2 :] + words[: n // 2]):
                names[len(rows)] = (n, trial)
                rows.append((len(rows), " ".join(text)))
    got = om.fingerprints_with_edits(spark.createDataFrame(rows, "doc_id long, text string")).where("doc_id % 2 = 0").collect()
    for n in (20, 50, 100):
        near = [r["near_next"] for r in got if names[r["doc_id"]][0] == n]
        print(n, sum(near) / len(near))
        assert sum(near) / len(near) < 0.6


def test_layout_of_long_texts_gives_the_same_fingerprints(spark, monkeypatch):
    texts = [" ".join(f"w{i * i % 997}" for i in range(n)) for n in (300, 2000)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = [r["fingerprint"] for r in om.fingerprints_with_edits(df).orderBy("doc_id").collect()]
    monkeypatch.setattr(om, "LONG_FROM", 256)  # both texts count as long now: LONG bits of position, none of the round
    assert want == [r["fingerprint"] for r in om.fingerprints_with_edits(df).orderBy("doc_id").collect()]


def test_clashing_columns_and_repeated_ids(spark):
    rows = [(1, "b c d", "x", 9), (1, "a b c", "y", 9), (2, None, None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, fingerprint string, _bucket int")
    got = om.fingerprints_with_edits(df).orderBy("doc_id", "fingerprint").collect()
    assert len(got) == 3 and sorted(r["fingerprint"] for r in got) == sorted(as_text(brute(t or "")) for t in ("b c d", "a b c", None))


def test_single_row_and_empty_table(spark):
    df = spark.createDataFrame([(None, "a b c")], "doc_id long, text string")
    assert om.fingerprints_with_edits(df).first()["near_next"] == 1.0
    assert om.fingerprints_with_edits(df.limit(0)).count() == 0
