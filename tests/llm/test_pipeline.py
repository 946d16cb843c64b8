import hashlib
import re

import corpus_pipeline
from coaccess.session import load

SF = "/root/testdata/sf0.001"


def test_stages_keep_columns_and_take_effect(spark):
    docs = load(spark, SF, "documents")
    columns, counts = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        made = stage(spark, docs, SF)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert made.columns == columns
        made = made.cache()
        counts.append(made.count())
        before, docs = docs, made
    assert counts[1] <= counts[0] and counts[2] <= counts[1] and counts[3] <= counts[2] and counts[5] == counts[4]
    texts = {r["doc_id"]: r["text"] for r in before.select("doc_id", "text").collect()}
    for r in docs.collect():
        assert r["decoded_sha256"] == hashlib.sha256((texts[r["doc_id"]] or "").encode()).hexdigest() and len(r["ids"]) == r["n_tokens"]


def odd_table(spark, folder, rows):
    schema = "doc_id long, text string, lang string, source string, n_chars long, deduped string, N_TOKENS long, lang_pred string, _copies int"
    spark.createDataFrame(rows, schema).write.parquet(f"{folder}/documents.parquet")
    labels = [(i, i % 2, 0) for i in range(40)] + [(None, 1, 0), (1, None, None)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return str(folder)


ENGLISH, GERMAN = "the quick brown fox jumps over the lazy dog and runs away from house number", "der schnelle braune fuchs springt über den faulen hund und läuft weg vom haus nummer"


def test_odd_rows_in_every_stage(spark, tmp_path):
    row = lambda i, text, lang=None: (i, text, lang, None, None, f"own {i}", 7, "own", None)
    rows = [row(i, f"{(ENGLISH, GERMAN)[i % 2]} {i} {' '.join(f'{x}{i}' for x in 'abcdefgh')}", ("en", "de")[i % 2]) for i in range(40)]
    rows += [row(40, None), row(41, ""), row(42, "12 34"), row(None, ENGLISH), row(None, None), row(44, "the end " * 60_000), row(2, rows[2][1], "en"), row(2, rows[2][1], "en")]
    sf = odd_table(spark, tmp_path, rows)
    docs = load(spark, sf, "documents")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        made = corpus_pipeline.written(stage(spark, docs, sf), name)
        assert made.columns == docs.columns and made.where("deduped not like 'own%' or N_TOKENS != 7 or lang_pred != 'own' or _copies is not null").isEmpty()
        docs = made
    left = {r["doc_id"] for r in docs.collect()}
    assert not left & {40, 41, 42} and 44 in left and len(left & set(range(40))) > 30
    last = corpus_pipeline.run(spark, sf)
    assert {r["doc_id"] for r in last.collect()} == left and last.where("size(ids) != n_tokens").isEmpty()


def test_empty_tables_stay_empty(spark, tmp_path):
    assert corpus_pipeline.run(spark, odd_table(spark, tmp_path, [])).isEmpty()


def test_stages_decide_as_brute_force_does(spark, tmp_path):
    """Line dedup and the near-copy stage against plain Python on the rows that each of them gets."""
    docs = load(spark, SF, "documents")
    kept = stage_rows(corpus_pipeline.line_stage(spark, docs, SF))
    seen, want = set(), {}
    for d in sorted(stage_rows(docs)):
        lines, gone = (stage_rows(docs)[d] or "").split("\n"), set()
        for i in range(len(lines) - 2):
            window = tuple(lines[i : i + 3])
            if "".join(window).strip() and window in seen:
                gone |= {i, i + 1, i + 2}
            seen.add(window)
        text = "\n".join(x for i, x in enumerate(lines) if i not in gone)
        if not gone or text.strip():
            want[d] = text
    assert kept == want
    some = spark.createDataFrame([(i, t) for i, t in want.items()], "doc_id long, text string")
    sets = {d: shingles_of(t) for d, t in want.items()}
    group = {d: d for d in sets}

    def find(d):
        while group[d] != d:
            d = group[d]
        return d

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * len(sets[a] | sets[b]):
                low, high = sorted((find(a), find(b)))
                group[high] = low
    assert set(stage_rows(corpus_pipeline.near_copy_stage(spark, some, SF))) == {d for d in ids if find(d) == d}


def stage_rows(df):
    return {r["doc_id"]: r["text"] for r in df.collect()}


def shingles_of(text):
    words = [w for w in re.split("[\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")) if w]
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def test_release_reaches_the_executors(spark, monkeypatch):
    from coaccess.llm import common

    monkeypatch.setattr(common.session, "release", lambda spark: None)  # the driver's part
    beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans
    full = lambda: sum(b.getCollectionCount() for b in beans() if any(x in b.getName() for x in ("Old", "MarkSweep")))
    before = full()
    common.release(spark)
    assert full() > before


def test_a_worker_hands_back_memory_after_each_task(spark, monkeypatch):
    import pyarrow as pa

    from coaccess.llm import common

    given_back = []
    monkeypatch.setattr(common.pa, "default_memory_pool", lambda: type("Pool", (), {"release_unused": lambda self: given_back.append(1)})())
    batch = pa.RecordBatch.from_pydict({"id": [1, 2]})
    assert [b.num_rows for b in common.handing_back(lambda batches: batches)(iter([batch, batch]))] == [2, 2]
    assert given_back == [1]
