"""Registered queries over the methods, each beside its DuckDB text where SQL can say it.

Doubles are rounded to six digits. The fixed model w(idx) = (idx mod 7 - 3) / 8 and dyadic steps keep every
support-vector quantity exact in both engines, whatever the order of summation.
"""

from __future__ import annotations

import contextlib

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coaccess.functions.hashing import duck_int
from coaccess.functions.losses import duck_coefficient, duck_loss
from coaccess.operators import access, factor, graph, measure, partition, stats, store, train, uda
from coaccess.operators.access import schedule
from coaccess.session import cut, kept, kept_at, load, release, remove, scratch_path
from coaccess.sources import workloads
from coaccess.sources.workloads import DUCK, WORKLOADS
from coaccess.streaming import online

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
SEED, K, RHO, ROUNDS = 42, 12, 10.0, 12
R6 = lambda c: F.round(c, 6) + F.lit(0.0)


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def fixed_model(cells: DataFrame) -> DataFrame:
    return cells.select("idx").distinct().select("idx", ((F.col("idx") % 7 - 3) / 8.0).alias("w"))


FIXED = "m AS MATERIALIZED (SELECT DISTINCT idx, (idx % 7 - 3) / 8.0::DOUBLE AS w FROM cells)"
DOTS = "dots AS MATERIALIZED (SELECT ex_id, sum(val * w) AS dot FROM cells JOIN m USING (idx) GROUP BY ex_id)"
TOP = f"top AS MATERIALIZED (SELECT idx, count(*) AS n FROM cells GROUP BY idx ORDER BY n DESC, idx LIMIT {K})"
KEPT = "kept AS MATERIALIZED (SELECT ex_id, idx FROM cells WHERE idx IN (SELECT idx FROM top))"


def plan_sql(batch: int, workers: int, source: str = "labels", name: str = "plan", epoch: int = 0) -> str:
    return f"""{name} AS MATERIALIZED (SELECT ex_id, rn, rn // {batch} AS batch, (rn // {batch}) % {workers} AS worker, (rn // {batch}) // {workers} AS wave
 FROM (SELECT ex_id, row_number() OVER (ORDER BY md5(ex_id || '|{SEED}|{epoch}'), ex_id) - 1 AS rn FROM (SELECT DISTINCT ex_id FROM {source}) AS d) AS q)"""


# ---- statistics -----------------------------------------------------------------------------------


def _card_sql() -> str:
    parts = []
    for name in ("text", "ngram", "basket", "cat"):
        parts.append(
            f"""SELECT * FROM (WITH {DUCK[name]}, f AS (SELECT idx, count(*) AS n FROM cells GROUP BY idx), e AS (SELECT ex_id, count(*) AS n FROM cells GROUP BY ex_id)
 SELECT '{name}' AS name, (SELECT count(*) FROM f) AS dims, (SELECT count(*) FROM e) AS examples, CAST((SELECT sum(n) FROM f) AS BIGINT) AS nnz, (SELECT max(n) FROM e) AS max_nnz,
 CAST((SELECT sum(n) FROM f) * 16 AS BIGINT) AS bytes, (SELECT count(*) FROM f) * 12 AS model_bytes) AS t_{name}"""
        )
    return " UNION ALL ".join(parts)


@query("dataset_card", _card_sql())
def dataset_card(spark: SparkSession, sf: str) -> DataFrame:
    cards = [measure.dataset_card(WORKLOADS[n](spark, sf)[0], n) for n in ("text", "ngram", "basket", "cat")]
    out = cards[0]
    for c in cards[1:]:
        out = out.unionByName(c)
    return out


@query("index_frequency", f"WITH {DUCK['text']} SELECT idx, count(*) AS n FROM cells GROUP BY idx")
def index_frequency(spark, sf):
    return stats.index_frequency(WORKLOADS["text"](spark, sf)[0])


@query("ngram_frequency", f"WITH {DUCK['ngram']} SELECT idx, count(*) AS n FROM cells GROUP BY idx")
def ngram_frequency(spark, sf):
    return stats.index_frequency(WORKLOADS["ngram"](spark, sf)[0])


@query("vocabulary_index", f"SELECT t, row_number() OVER (ORDER BY n DESC, t) AS idx FROM (SELECT t, count(*) AS n FROM ({workloads._TEXT}) AS q GROUP BY t) AS z")
def vocabulary_index(spark, sf):
    docs = load(spark, sf, "documents")
    return workloads.vocabulary(docs.select(F.col("doc_id").alias("ex_id"), F.explode(workloads.words_of("text")).alias("t")).distinct())


@query("top_k_exact", f"WITH {DUCK['text']} SELECT idx, count(*) AS n FROM cells GROUP BY idx ORDER BY n DESC, idx LIMIT 100")
def top_k_exact(spark, sf):
    return stats.top_k_exact(WORKLOADS["text"](spark, sf)[0], 100)


@query("top_k_sketch", f"WITH {DUCK['text']} SELECT row_number() OVER (ORDER BY n DESC) AS place, n FROM (SELECT count(*) AS n FROM cells GROUP BY idx ORDER BY n DESC LIMIT 50) AS q")
def top_k_sketch(spark, sf):
    """Counts only: which of equally frequent indices come last is the sketch's own matter."""
    found = stats.top_k_sketch(WORKLOADS["text"](spark, sf)[0], 50, 400_000)
    return found.select(F.row_number().over(Window.orderBy(F.desc("n"))).cast("long").alias("place"), "n")


_PROFILE = f"""WITH {DUCK['text']}, f AS (SELECT idx, count(*) AS n FROM cells GROUP BY idx), l AS (SELECT n, count(*) AS c FROM f GROUP BY n),
r AS (SELECT n, c, CAST(sum(c) OVER (ORDER BY n DESC) AS BIGINT) AS r1 FROM l)
SELECT CAST(sum(c) AS BIGINT) AS dims, CAST(sum(n * c) AS BIGINT) AS nnz, max(n) AS max_n, round(-regr_slope(ln(n), ln(r1)), 6) AS zipf,
 {', '.join(f"round(sum(n * greatest(0, least(r1, {k}) - (r1 - c))) / sum(n * c), 6) AS share_{k}" for k in (10, 100, 1000))} FROM r"""


@query("frequency_profile", _PROFILE)
def frequency_profile(spark, sf):
    return stats.frequency_profile(WORKLOADS["text"](spark, sf)[0])


_CMS = f"""WITH {DUCK['text']}, x AS (SELECT idx, r, {duck_int("idx || '|' || r || '|42'")} % 4096 AS b FROM (SELECT DISTINCT idx FROM cells) AS d, (VALUES (0), (1), (2), (3)) AS t(r)),
f AS (SELECT idx, count(*) AS n FROM cells GROUP BY idx), s AS (SELECT x.r, x.b, sum(f.n) AS n FROM x JOIN f USING (idx) GROUP BY 1, 2),
e AS (SELECT x.idx, min(s.n) AS n FROM x JOIN s ON x.r = s.r AND x.b = s.b GROUP BY x.idx)
SELECT count(*) AS ids, CAST(min(e.n - f.n) AS BIGINT) AS least_over, CAST(sum(e.n - f.n) AS BIGINT) AS total_over FROM e JOIN f USING (idx)"""


@query("cms_overestimate", _CMS)
def cms_overestimate(spark, sf):
    cells = WORKLOADS["text"](spark, sf)[0]
    exact = stats.index_frequency(cells)
    found = stats.cms_estimate(stats.cms_build(cells), exact).withColumnRenamed("n", "e").join(exact, "idx")
    return found.agg(F.count(F.lit(1)).alias("ids"), F.min(F.col("e") - F.col("n")).alias("least_over"), F.sum(F.col("e") - F.col("n")).alias("total_over"))


@query("reservoir_sample", "SELECT doc_id AS ex_id FROM documents ORDER BY md5(doc_id || '|42'), doc_id LIMIT 100")
def reservoir_sample(spark, sf):
    return stats.reservoir_sample(load(spark, sf, "documents").select(F.col("doc_id").alias("ex_id")), 100)


@query("prune_topk", f"WITH {DUCK['text']}, {TOP} SELECT ex_id, count(*) AS n FROM cells WHERE idx IN (SELECT idx FROM top) GROUP BY ex_id")
def prune_topk(spark, sf):
    cells = WORKLOADS["text"](spark, sf)[0]
    return stats.prune(cells, stats.top_k_exact(cells, K)).groupBy("ex_id").agg(F.count(F.lit(1)).alias("n"))


# ---- partitioning ---------------------------------------------------------------------------------


def kept_cells(spark, sf, name: str = "text") -> DataFrame:
    cells = WORKLOADS[name](spark, sf)[0]
    return cut(stats.prune(cells, stats.top_k_exact(cells, K)))


def rounds_sql(rounds: int) -> str:
    """Greedy rounds as chained tables: map, occurrences, pairs, best pair, next map; a round without gain changes nothing."""
    parts = ["map0 AS MATERIALIZED (SELECT idx, idx AS key FROM top)"]
    for r in range(1, rounds + 1):
        parts.append(
            f"""occ{r} AS MATERIALIZED (SELECT DISTINCT ex_id, key FROM kept JOIN map{r - 1} USING (idx)),
 nod{r} AS MATERIALIZED (SELECT key, count(*) AS n, (SELECT count(*) FROM map{r - 1} AS z WHERE z.key = occ{r}.key) AS s FROM occ{r} GROUP BY key),
 par{r} AS MATERIALIZED (SELECT a.key AS i, b.key AS j, count(*) AS m FROM occ{r} AS a JOIN occ{r} AS b ON a.ex_id = b.ex_id AND a.key < b.key GROUP BY 1, 2),
 gai{r} AS MATERIALIZED (SELECT i, j, m * {RHO}::DOUBLE - ((x.n - m) * y.s + (y.n - m) * x.s) AS gain FROM par{r} JOIN nod{r} AS x ON i = x.key JOIN nod{r} AS y ON j = y.key),
 bes{r} AS MATERIALIZED (SELECT * FROM gai{r} WHERE gain > 0 ORDER BY gain DESC, i, j LIMIT 1),
 map{r} AS MATERIALIZED (SELECT idx, CASE WHEN key = (SELECT j FROM bes{r}) THEN (SELECT i FROM bes{r}) ELSE key END AS key FROM map{r - 1})"""
        )
    return f"WITH {DUCK['text']}, {TOP}, {KEPT}, " + ", ".join(parts)


_NODES = f"WITH {DUCK['text']}, {TOP}, {KEPT}, "
_AFF = "SELECT a.idx AS p_i, b.idx AS p_j, count(*) AS n FROM kept AS a JOIN kept AS b ON a.ex_id = b.ex_id AND a.idx <= b.idx GROUP BY 1, 2"
_GAIN = f"""a AS MATERIALIZED ({_AFF}), g AS (SELECT a.p_i, a.p_j, a.n * {RHO}::DOUBLE - ((x.n - a.n) + (y.n - a.n)) AS gain
 FROM a JOIN a AS x ON x.p_i = a.p_i AND x.p_j = a.p_i JOIN a AS y ON y.p_i = a.p_j AND y.p_j = a.p_j WHERE a.p_i < a.p_j)"""


@query("affinity", _NODES.rstrip(", ") + " " + _AFF)
def affinity(spark, sf):
    return partition.affinity(kept_cells(spark, sf))


def _gains(spark, sf):
    found = partition.affinity(kept_cells(spark, sf))
    return partition.merge_gains(found, partition.group_sizes(found, None), RHO)


@query("merge_gain", _NODES + _GAIN + " SELECT p_i, p_j, gain FROM g")
def merge_gain(spark, sf):
    return _gains(spark, sf)


@query("best_merge", _NODES + _GAIN + " SELECT p_i, p_j, gain FROM g ORDER BY gain DESC, p_i, p_j LIMIT 1")
def best_merge(spark, sf):
    return partition.best_merge(_gains(spark, sf))


_MAP = rounds_sql(ROUNDS) + f" SELECT idx, key FROM map{ROUNDS} WHERE key IN (SELECT key FROM map{ROUNDS} GROUP BY key HAVING count(*) > 1)"


@query("greedy_map", _MAP)
def greedy_map(spark, sf):
    return partition.greedy_local(kept_cells(spark, sf), RHO)[0]


@query("greedy_map_rounds", _MAP)
def greedy_map_rounds(spark, sf):
    return partition.greedy_rounds(kept_cells(spark, sf), RHO)[0]


@query("greedy_map_by_component", _MAP)
def greedy_map_by_component(spark, sf):
    return partition.greedy_by_component(kept_cells(spark, sf), RHO)


@query("greedy_map_udtf", _MAP)
def greedy_map_udtf(spark, sf):
    uda.register(spark)
    partition.patterns(kept_cells(spark, sf)).withColumn("rho", F.lit(RHO)).createOrReplaceTempView("coaccess_patterns")
    return spark.sql("SELECT * FROM co_access_groups(TABLE(coaccess_patterns) WITH SINGLE PARTITION)")


@query("merge_log", rounds_sql(ROUNDS) + " " + " UNION ALL ".join(f"SELECT CAST({r} AS BIGINT) AS round, i AS p_i, j AS p_j, gain FROM bes{r}" for r in range(1, ROUNDS + 1)))
def merge_log(spark, sf):
    return spark.createDataFrame(partition.greedy_local(kept_cells(spark, sf), RHO)[1], "round long, p_i long, p_j long, gain double")


@query("greedy_map_large")
def greedy_map_large(spark, sf):
    return partition.build_index_map(WORKLOADS["text"](spark, sf)[0], 100, 1.0, RHO, "exact")[0]


def _cost_sql(key: str) -> str:
    return f"""WITH {DUCK['basket']}, k AS (SELECT ex_id, idx, {key} AS key FROM cells), u AS (SELECT key, count(DISTINCT ex_id) AS n, count(DISTINCT idx) AS s FROM k GROUP BY key)
 SELECT CAST(sum(n) AS BIGINT) AS requests, CAST(sum(n * ({RHO} + s)) AS DOUBLE) AS cost FROM u"""


for _name, _key, _sql in (("singleton", lambda: F.col("idx"), "idx"), ("range", lambda: partition.range_key(8), "idx // 8"), ("single", partition.single_key, "0")):

    def _cost(spark, sf, key=_key):
        return partition.total_cost(WORKLOADS["basket"](spark, sf)[0], None, RHO, key()).select("requests", "cost")

    query(f"total_cost_{_name}", _cost_sql(_sql))(_cost)


@query("components_lineitem")
def components_lineitem(spark, sf):
    """Components of the graph between all orders and parts (recursive SQL is quadratic on it: tests hold it against brute force)."""
    from coaccess.functions.hashing import token_index

    side = lambda p, c: token_index(F.concat(F.lit(p), F.col(c).cast("string")))
    return graph.components(load(spark, sf, "lineitem").select(side("o", "l_orderkey").alias("a"), side("p", "l_partkey").alias("b")))


@query("co_occurrence_strength", _NODES + f"""a AS MATERIALIZED ({_AFF}) SELECT round(avg(a.n / least(x.n, y.n)::DOUBLE), 6) AS strength, count(*) AS pairs
 FROM a JOIN a AS x ON x.p_i = a.p_i AND x.p_j = a.p_i JOIN a AS y ON y.p_i = a.p_j AND y.p_j = a.p_j WHERE a.p_i < a.p_j""")
def co_occurrence_strength(spark, sf):
    return measure.co_occurrence_strength(WORKLOADS["text"](spark, sf)[0], K).select(F.round("strength", 6).alias("strength"), "pairs")


# ---- store and access -----------------------------------------------------------------------------


def page_map(spark) -> DataFrame:
    """Indices below 200 in pages of eight."""
    return spark.range(200).select(F.col("id").alias("idx"), (F.floor(F.col("id") / 8) * 8).cast("long").alias("key"))


_PAGE = "CASE WHEN idx < 200 THEN idx // 8 * 8 ELSE idx END"


@query("composite_store", f"WITH {DUCK['basket']}, {FIXED} SELECT {_PAGE} AS key, count(*) AS members, CAST(sum(idx) AS BIGINT) AS sum_idx, sum(w) AS sum_w FROM m GROUP BY 1")
def composite_store(spark, sf):
    model = fixed_model(WORKLOADS["basket"](spark, sf)[0])
    kept = store.to_composite_store(model, page_map(spark))
    total = F.aggregate("members", F.lit(0.0), lambda a, m: a + m["w"])
    ids = F.aggregate("members", F.lit(0).cast("long"), lambda a, m: a + m["idx"])
    return kept.select("key", F.size("members").cast("long").alias("members"), ids.alias("sum_idx"), total.alias("sum_w"))


@query("store_round_trip", f"WITH {DUCK['basket']}, {FIXED} SELECT idx, w FROM m")
def store_round_trip(spark, sf):
    return store.from_store(store.to_composite_store(fixed_model(WORKLOADS["basket"](spark, sf)[0]), page_map(spark)))


@query("multi_get", f"WITH {DUCK['basket']}, {FIXED} SELECT idx, w FROM m WHERE {_PAGE} IN (SELECT {_PAGE} FROM cells JOIN labels USING (ex_id) WHERE label > 0)")
def multi_get(spark, sf):
    cells, labels = WORKLOADS["basket"](spark, sf)
    wanted = partition.keyed(cells.join(labels.where("label > 0"), "ex_id", "left_semi"), page_map(spark))
    return store.from_store(store.multi_get(store.to_composite_store(fixed_model(cells), page_map(spark)), wanted))


@query("map_examples", f"WITH {DUCK['basket']} SELECT ex_id, {_PAGE} AS key, count(*) AS n, sum(val) AS total FROM cells GROUP BY 1, 2")
def map_examples(spark, sf):
    mapped = access.map_examples(WORKLOADS["basket"](spark, sf)[0], page_map(spark))
    return mapped.select("ex_id", "key", F.size("entries").cast("long").alias("n"), F.aggregate("entries", F.lit(0.0), lambda a, e: a + e["val"]).alias("total"))


_LADDER = """per AS (SELECT wave, batch, worker, key, count(*) AS nnz, count(DISTINCT ex_id) AS ex FROM uses GROUP BY 1, 2, 3, 4),
 w AS (SELECT wave, key, sum(nnz) AS nnz, sum(ex) AS ex, count(*) AS d, count(DISTINCT worker) AS k FROM per GROUP BY 1, 2)"""
_LADDER_OUT = """CAST(sum(nnz) AS BIGINT) AS naive, CAST(sum(ex) AS BIGINT) AS composite, CAST(sum(d) AS BIGINT) AS directory, count(*) AS shared, CAST(sum(d) AS BIGINT) AS refreshes,
 CAST(sum(k - 1) AS BIGINT) AS useful_pushes, max(k) AS max_contention, round(avg(k), 6) AS avg_contention FROM w"""


def _threads_sql(name: str, key: str = "idx") -> str:
    return " UNION ALL ".join(
        f"SELECT * FROM (WITH {DUCK[name]}, {plan_sql(16, t)}, uses AS (SELECT *, {key} AS key FROM cells JOIN plan USING (ex_id)), {_LADDER} SELECT {t} AS threads, {_LADDER_OUT}) AS t{t}" for t in (1, 2, 4, 8, 16)
    )


def requests_by_threads(spark, sf, name: str, index_map=None) -> DataFrame:
    cells, labels = WORKLOADS[name](spark, sf)
    threads = (1, 2, 4, 8, 16)
    return access.ladder_by_threads(access.uses(cells, schedule(labels, 16, 1), index_map), threads)


@query("requests_by_threads", _threads_sql("text"))
def requests_text(spark, sf):
    return requests_by_threads(spark, sf, "text")


@query("requests_by_threads_basket", _threads_sql("basket", _PAGE))
def requests_basket(spark, sf):
    return requests_by_threads(spark, sf, "basket", page_map(spark))


_KEYED = f"keyed AS MATERIALIZED (SELECT c.ex_id, c.idx, coalesce(m.key, c.idx) AS key FROM cells AS c LEFT JOIN map{ROUNDS} AS m ON c.idx = m.idx)"


def _learned_threads_sql() -> str:
    """The greedy map of the rounds in SQL, then the ladder for each number of workers."""
    plan = plan_sql(16, 1)
    head = rounds_sql(ROUNDS) + f", {_KEYED}, {plan}, u AS MATERIALIZED (SELECT keyed.ex_id, key, batch FROM keyed JOIN plan ON keyed.ex_id = plan.ex_id)"
    head += ", per AS MATERIALIZED (SELECT batch, key, count(*) AS nnz, count(DISTINCT ex_id) AS ex FROM u GROUP BY 1, 2), t AS (SELECT unnest([1, 2, 4, 8, 16]) AS threads)"
    head += ", w AS (SELECT threads, batch // threads AS wave, key, sum(nnz) AS nnz, sum(ex) AS ex, count(*) AS d FROM per, t GROUP BY 1, 2, 3)"
    return head + """ SELECT CAST(threads AS INTEGER) AS threads, CAST(sum(nnz) AS BIGINT) AS naive, CAST(sum(ex) AS BIGINT) AS composite, CAST(sum(d) AS BIGINT) AS directory, count(*) AS shared,
 CAST(sum(d) AS BIGINT) AS refreshes, CAST(sum(d - 1) AS BIGINT) AS useful_pushes, max(d) AS max_contention, round(avg(d), 6) AS avg_contention FROM w GROUP BY threads"""


@query("requests_by_threads_learned", _learned_threads_sql())
def requests_learned(spark, sf):
    """Requests against workers under the map that the greedy search has learned."""
    return requests_by_threads(spark, sf, "text", partition.greedy_local(kept_cells(spark, sf), RHO)[0])


@query("reduced_requests_learned", rounds_sql(ROUNDS) + f""", {_KEYED}, e AS (SELECT ex_id, count(*) AS n, count(DISTINCT key) AS k FROM keyed GROUP BY ex_id)
 SELECT CAST(sum(n) AS BIGINT) AS nnz, CAST(sum(k) AS BIGINT) AS composite, CAST(sum(n - k) AS BIGINT) AS reduced FROM e""")
def reduced_requests_learned(spark, sf):
    return measure.reduced_requests(WORKLOADS["text"](spark, sf)[0], partition.greedy_local(kept_cells(spark, sf), RHO)[0])


@query("reduced_requests_by_k")
def reduced_requests_by_k(spark, sf):
    """Requests saved on two workloads for K in 0, 100, 500, 1000; nothing is saved at 0, and skewed data gains more."""
    out = None
    for name in ("text", "basket"):
        cells = cut(WORKLOADS[name](spark, sf)[0])
        for k in (0, 100, 500, 1000):
            found = partition.build_index_map(cells, k, 0.01, RHO, "exact")[0]
            one = measure.reduced_requests(cells, found).select(F.lit(name).alias("workload"), F.lit(k).alias("k"), "nnz", "composite", "reduced")
            out = one if out is None else out.unionByName(one)
    return out


@query("reduced_requests", f"""WITH {DUCK['basket']}, e AS (SELECT ex_id, count(*) AS n, count(DISTINCT {_PAGE}) AS k FROM cells GROUP BY ex_id)
 SELECT CAST(sum(n) AS BIGINT) AS nnz, CAST(sum(k) AS BIGINT) AS composite, CAST(sum(n - k) AS BIGINT) AS reduced FROM e""")
def reduced_requests(spark, sf):
    return measure.reduced_requests(WORKLOADS["basket"](spark, sf)[0], page_map(spark))


_USES = f"WITH {DUCK['text']}, {plan_sql(16, 8)}, uses AS (SELECT *, idx AS key FROM cells JOIN plan USING (ex_id))"


def _uses(spark, sf, t=8):
    cells, labels = WORKLOADS["text"](spark, sf)
    return access.uses(cells, schedule(labels, 16, t))


@query("wasted_pushes", f"{_USES}, p AS (SELECT wave, key, count(DISTINCT worker) AS w FROM uses GROUP BY 1, 2) SELECT count(*) AS fetched, CAST(sum(8 - w) AS BIGINT) AS wasted FROM p")
def wasted_pushes(spark, sf):
    return access.wasted_pushes(_uses(spark, sf), 8)


@query("push_requesters", f"""{_USES}, w AS (SELECT DISTINCT wave, worker, key FROM uses),
 r AS (SELECT wave, key, worker, row_number() OVER (PARTITION BY wave, key ORDER BY {duck_int("wave || '|' || worker || '|' || key || '|42'")}, worker) AS r FROM w)
 SELECT wave, CAST(worker AS INTEGER) AS worker, count(*) AS fetches FROM r WHERE r = 1 GROUP BY 1, 2""")
def push_requesters(spark, sf):
    return access.push_requesters(_uses(spark, sf)).groupBy("wave", "worker").agg(F.count(F.lit(1)).alias("fetches"))


@query("push_timeline", f"""{_USES}, s AS (SELECT wave, worker, key, row_number() OVER (PARTITION BY wave, worker ORDER BY rn, key) AS step FROM (SELECT DISTINCT wave, worker, key, rn FROM uses) AS q),
 f AS (SELECT wave, key, min(step) AS step0 FROM s GROUP BY 1, 2)
 SELECT s.wave, count(*) AS entries, CAST(sum(CASE WHEN step <= step0 THEN 1 ELSE 0 END) AS BIGINT) AS served_at_fetch, CAST(sum(CASE WHEN step > step0 THEN 1 ELSE 0 END) AS BIGINT) AS served_later
 FROM s JOIN f ON s.wave = f.wave AND s.key = f.key GROUP BY s.wave""")
def push_timeline(spark, sf):
    return access.push_timeline(_uses(spark, sf))


@query("disjoint_waves", f"{_USES}, p AS (SELECT wave, key, count(DISTINCT worker) AS w FROM uses GROUP BY 1, 2) SELECT wave, CAST(sum(CASE WHEN w > 1 THEN 1 ELSE 0 END) AS BIGINT) AS shared_keys FROM p GROUP BY wave")
def disjoint_waves(spark, sf):
    return access.disjoint_waves(_uses(spark, sf))


@query("resident_state", f"{_USES}, p AS (SELECT wave, worker, count(DISTINCT idx) AS e, count(DISTINCT ex_id) AS d FROM uses GROUP BY 1, 2) SELECT max(e) AS max_entries, max(d) AS max_dots FROM p")
def resident_state(spark, sf):
    return access.resident_state(_uses(spark, sf))


@query("serial_dot_join_requests", f"""WITH {DUCK['basket']}, p AS (SELECT ex_id, list_sort(list(DISTINCT idx // 8)) AS pages FROM cells GROUP BY ex_id),
 r AS (SELECT pages, pages[1] AS d, (row_number() OVER (PARTITION BY pages[1] ORDER BY pages, ex_id) - 1) // 16 AS g FROM p),
 a AS (SELECT DISTINCT d, g, unnest(pages) AS page FROM r) SELECT count(*) AS requests, count(DISTINCT d || '|' || g) AS groups FROM a""")
def serial_dot_join_requests(spark, sf):
    return access.serial_dot_join(WORKLOADS["basket"](spark, sf)[0], 8, 16)


_CAPACITIES, _SHARDS = (0.008, 0.08, 0.83), 4


def _cache_sql() -> str:
    """Misses by reuse distance in each shard: a request misses if as many other keys came since its key's last use as the shard holds."""
    orders = {"per_index": ("SELECT DISTINCT wave, rn, worker, key FROM uses", "wave, rn, key"), "local_batch": ("SELECT DISTINCT wave, batch, worker, key FROM uses", "wave, batch, key")}
    orders |= {"directory": ("SELECT DISTINCT wave, batch, worker, key FROM uses", "wave, key, batch"), "shared": ("SELECT DISTINCT wave, key FROM uses", "wave, key")}
    parts = [f"WITH {DUCK['basket']}, {plan_sql(16, 16)}, uses AS MATERIALIZED (SELECT *, idx AS key FROM cells JOIN plan USING (ex_id)), b AS MATERIALIZED (SELECT count(DISTINCT idx) * 12 AS bytes FROM cells)"]
    for p, (rows, order) in orders.items():
        parts.append(
            f"""r_{p} AS MATERIALIZED (SELECT s, key, i, lag(i) OVER (PARTITION BY key ORDER BY i) AS before, lead(i) OVER (PARTITION BY key ORDER BY i) AS after
 FROM (SELECT key % {_SHARDS} AS s, key, row_number() OVER (PARTITION BY key % {_SHARDS} ORDER BY {order}) AS i FROM ({rows}) AS q) AS z),
 d_{p} AS MATERIALIZED (SELECT a.s, a.i, any_value(a.before) AS before, count(x.i) AS d FROM r_{p} AS a LEFT JOIN r_{p} AS x ON x.s = a.s AND x.i > a.before AND x.i < a.i AND (x.after IS NULL OR x.after > a.i) GROUP BY a.s, a.i)"""
        )
    parts[1:] = [", ".join(parts[1:])]
    each = [
        f"SELECT '{p}' AS policy, CAST(floor(bytes * {f}) AS INTEGER) AS capacity, count(*) FILTER (WHERE NOT missed) AS hits, count(*) FILTER (WHERE missed) AS misses, 11.0::DOUBLE * count(*) FILTER (WHERE missed) AS secs"
        f" FROM (SELECT bytes, before IS NULL OR d >= CAST(floor(bytes * {f}) AS BIGINT) // {_SHARDS} // 12 AS missed FROM d_{p}, b) AS m GROUP BY bytes"
        for p in orders
        for f in _CAPACITIES
    ]
    return ", ".join(parts) + " " + " UNION ALL ".join(each)


@query("cache_misses", _cache_sql())
def cache_misses(spark, sf):
    """LRU misses of the whole trace for caches of 0.8, 8 and 83 percent of the model, per-index against shared."""
    cells, labels = WORKLOADS["basket"](spark, sf)
    rows = cut(access.uses(cells, schedule(labels, 16, 16)))
    sizes = rows.select("key").distinct().withColumn("size", F.lit(1))
    bytes_ = sizes.count() * 12
    out = None
    for policy in ("per_index", "local_batch", "directory", "shared"):
        requests = cut(access.trace(rows, sizes, policy))
        one = measure.cache_sweep(requests, [int(bytes_ * f) for f in _CAPACITIES], shards=_SHARDS).withColumn("policy", F.lit(policy))
        out = one if out is None else out.unionByName(one)
    return out


@query("policy_times")
def policy_times(spark, sf):
    """Simulated time of an epoch under each way to organise concurrent access, behind a barrier after each wave or not."""
    return measure.policy_times(*WORKLOADS["basket"](spark, sf), page_map(spark))


def _scheme_sql(name: str, key: str) -> str:
    return f"""SELECT '{name}' AS scheme, (SELECT count(*) FROM (SELECT DISTINCT ex_id, {key} AS key FROM cells) AS q) AS gets,
 CAST((SELECT sum({RHO} + s) FROM (SELECT DISTINCT ex_id, {key} AS key FROM cells) AS q JOIN (SELECT {key} AS key, count(DISTINCT idx) AS s FROM cells GROUP BY 1) AS z USING (key)) AS DOUBLE) AS cost,
 CAST((SELECT sum(s - u) FROM (SELECT ex_id, {key} AS key, count(*) AS u FROM cells GROUP BY 1, 2) AS q JOIN (SELECT {key} AS key, count(DISTINCT idx) AS s FROM cells GROUP BY 1) AS z USING (key)) AS BIGINT) AS wasted"""


@query("scheme_costs", f"WITH {DUCK['basket']} " + " UNION ALL ".join(_scheme_sql(*x) for x in (("singleton", "idx"), ("pages", _PAGE), ("range", "idx // 8"), ("single", "0"))))
def scheme_costs(spark, sf):
    cells, labels = WORKLOADS["basket"](spark, sf)
    schemes = {"singleton": None, "pages": page_map(spark), "range": partition.range_key(8), "single": partition.single_key()}
    return measure.scheme_costs(cut(cells), schedule(labels, 16, 8), schemes, RHO)


# ---- dot-products, losses, training ---------------------------------------------------------------


@query("dot_full", f"WITH {DUCK['text']}, {FIXED}, {DOTS} SELECT ex_id, dot + 0.0 AS dot FROM dots")
def dot_full(spark, sf):
    cells = WORKLOADS["text"](spark, sf)[0]
    return train.dots(cells, fixed_model(cells))


@query("dot_partial_equals_full", f"WITH {DUCK['basket']}, {FIXED}, {DOTS} SELECT ex_id, dot + 0.0 AS dot, true AS complete FROM dots")
def dot_partial(spark, sf):
    cells = WORKLOADS["basket"](spark, sf)[0]
    mapped = access.map_examples(cells, page_map(spark))
    found = train.running_dots(train.partial_dots(mapped, store.to_composite_store(fixed_model(cells), page_map(spark))), mapped)
    return found.select("ex_id", "dot", (F.col("seen") == F.col("need")).alias("complete"))


@query("dot_embeddings", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS dot FROM embeddings")
def dot_embeddings(spark, sf):
    return train.dense_dots(load(spark, sf, "embeddings"), "embedding", "embedding").select("vec_id", R6(F.col("dot")).alias("dot"))


for _task in ("svm", "lr", "ls"):

    def _loss(spark, sf, task=_task):
        cells, labels = WORKLOADS["text"](spark, sf)
        return train.objective(cells, labels, fixed_model(cells), task).select(R6(F.col("loss")).alias("loss"))

    query(f"loss_{_task}", f"WITH {DUCK['text']}, {FIXED}, {DOTS} SELECT round(sum({duck_loss(_task, 'coalesce(dot, 0.0)')}), 6) AS loss FROM labels LEFT JOIN dots USING (ex_id)")(_loss)

    def _gradient(spark, sf, task=_task):
        cells, labels = WORKLOADS["text"](spark, sf)
        return train.gradient(cells, labels, fixed_model(cells), task).select("idx", R6(F.col("g")).alias("g"))

    query(f"gradient_{_task}", f"""WITH {DUCK['text']}, {FIXED}, {DOTS}, c AS (SELECT ex_id, {duck_coefficient(_task)} AS c FROM dots JOIN labels USING (ex_id))
 SELECT idx, round(sum(c * val), 6) + 0.0 AS g FROM cells JOIN c USING (ex_id) WHERE c <> 0 GROUP BY idx""")(_gradient)


def step_sql(i: int, task: str, alpha: float, where: str = "true") -> str:
    """Tables of one step from model v{i-1} (absent: 0) to v{i} over the examples of ``where`` (a condition on plan)."""
    return f"""d{i} AS MATERIALIZED (SELECT ex_id, sum(val * coalesce(w, 0.0)) AS dot FROM cells LEFT JOIN v{i - 1} USING (idx) WHERE ex_id IN (SELECT ex_id FROM plan WHERE {where}) GROUP BY ex_id),
 c{i} AS MATERIALIZED (SELECT ex_id, {duck_coefficient(task)} AS c FROM d{i} JOIN labels USING (ex_id)),
 g{i} AS MATERIALIZED (SELECT idx, -{alpha!r} * sum(c * val) AS w FROM cells JOIN c{i} USING (ex_id) WHERE c <> 0 GROUP BY idx),
 v{i} AS MATERIALIZED (SELECT coalesce(a.idx, b.idx) AS idx, coalesce(a.w, 0.0) + coalesce(b.w, 0.0) AS w FROM v{i - 1} AS a FULL JOIN g{i} AS b ON a.idx = b.idx)"""


_ZERO = "v0 AS MATERIALIZED (SELECT idx, 0.0::DOUBLE AS w FROM cells WHERE false)"
ALPHA = 1 / 1024


def _gd_sql(task: str) -> str:
    return f"WITH {DUCK['text']}, {plan_sql(64, 4)}, {_ZERO}, " + ", ".join(step_sql(i, task, ALPHA) for i in (1, 2, 3)) + " SELECT idx, round(w, 6) + 0.0 AS w FROM v3"


def _waves_sql(task: str, batch: int, workers: int, waves: int, name: str = "text") -> str:
    """Every wave of an epoch, unrolled; a wave beyond the last changes nothing. ``waves`` covers sf0.01."""
    steps = ", ".join(step_sql(i, task, ALPHA, f"wave = {i - 1}") for i in range(1, waves + 1))
    return f"WITH {DUCK[name]}, {plan_sql(batch, workers)}, {_ZERO}, {steps} SELECT idx, round(w, 6) + 0.0 AS w FROM v{waves}"


for _task in ("svm", "lr"):

    def _gd(spark, sf, task=_task):
        cells, labels = WORKLOADS["text"](spark, sf)
        return train.fit_gd(cut(cells), labels, task, 3, ALPHA).select("idx", R6(F.col("w")).alias("w"))

    query(f"gd_{_task}_3steps", _gd_sql(_task))(_gd)


#: Waves after which the driver hands back what they left: threads, plans and shuffles whose number grows with the waves.
RELEASE_EVERY = 8


def one_epoch(cells, labels, batch_size, workers, task, step=train.wave_step) -> DataFrame:
    """Model after every wave of an epoch, so after every example; a wave reads its own examples, dealt on disk by wave.

    Each wave's model is a table of its own; the one it was made from is removed. Every ``RELEASE_EVERY`` waves the driver
    hands back memory.
    """
    spark = cells.sparkSession
    labels = cut(labels)
    plan = cut(schedule(labels, batch_size, workers))
    epoch = train.Epoch.write(cells.join(plan.select("ex_id", "wave"), "ex_id"), plan.join(labels, "ex_id"), "idx", scratch_path(spark, "epoch"))
    path = scratch_path(spark, "model")
    model = kept_at(train.empty_model(cells), path)
    for wave in range(epoch.waves):
        if wave % RELEASE_EVERY == 0:
            release(spark)
        asked, examples = epoch.wave(wave)
        before, path = path, scratch_path(spark, "model")
        model = kept_at(step(asked, examples.select("ex_id", "label"), examples.select("ex_id", "batch", "worker", F.lit(wave).alias("wave")), model, task, ALPHA, wave), path)
        remove(spark, before)
    return model.select("idx", R6(F.col("w")).alias("w"))


@contextlib.contextmanager
def text_on_disk(spark, sf):
    """The text workload for runs that read it again and again: cells as a table bucketed by example, removed afterwards."""
    cells, labels = WORKLOADS["text"](spark, sf)
    path = scratch_path(spark, "cells")
    name = store.save_by(cells, "ex_id", int(spark.conf.get("spark.sql.shuffle.partitions")), path)
    release(spark)  # the shuffled text goes
    try:
        yield spark.table(name), cut(labels)
    finally:
        store.forget_table(spark, name, path)


def stored_epoch(spark, sf, task: str, method: str, **flags) -> DataFrame:
    """The same on the store: the model of a trainer after one epoch, read back from its table."""
    with text_on_disk(spark, sf) as (cells, labels):
        index_map = cut(page_groups(cells)) if method == "co_access" else None
        fitted = train.CoAccessTrainer(task=task, method=method, workers=4, batch_size=64, epochs=1, **flags).fit(cells, labels, index_map, evaluate=False)
    return fitted.model.select("idx", R6(F.col("w")).alias("w")).where("w != 0")


def page_groups(cells: DataFrame) -> DataFrame:
    """A map for 60-bit indices: the K most frequent ones in pairs by rank."""
    ranked = stats.top_k_exact(cells, 100).withColumn("r", F.row_number().over(Window.orderBy(F.desc("n"), "idx")) - 1)  # K rows
    return ranked.select("idx", F.min("idx").over(Window.partitionBy(F.floor(F.col("r") / 2))).alias("key"))


_EPOCH = {t: _waves_sql(t, 64, 4, 4) for t in ("svm", "lr")}
query("wave_svm_epoch", _EPOCH["svm"])(lambda spark, sf: one_epoch(*WORKLOADS["text"](spark, sf), 64, 4, "svm"))
query("wave_lr_epoch", _EPOCH["lr"])(lambda spark, sf: one_epoch(*WORKLOADS["text"](spark, sf), 64, 4, "lr"))
query("wave_svm_epoch_in_memory", _EPOCH["svm"])(lambda spark, sf: one_epoch(*WORKLOADS["text"](spark, sf), 64, 4, "svm", train.in_memory_wave))
query("wave_svm_epoch_co_access", _EPOCH["svm"] + " WHERE round(w, 6) <> 0")(lambda spark, sf: stored_epoch(spark, sf, "svm", "co_access"))
query("wave_lr_epoch_co_access", _EPOCH["lr"] + " WHERE round(w, 6) <> 0")(lambda spark, sf: stored_epoch(spark, sf, "lr", "co_access"))
query("wave_svm_epoch_unshared", _EPOCH["svm"] + " WHERE round(w, 6) <> 0")(lambda spark, sf: stored_epoch(spark, sf, "svm", "co_access", share=False))
query("wave_svm_epoch_per_index", _EPOCH["svm"] + " WHERE round(w, 6) <> 0")(lambda spark, sf: stored_epoch(spark, sf, "svm", "per_index"))


def _stale_sql(i: int) -> str:
    return f"""d{i} AS MATERIALIZED (SELECT ex_id, sum(val * coalesce(w, 0.0)) AS dot FROM cells LEFT JOIN v{i - 1} USING (idx) WHERE ex_id IN (SELECT ex_id FROM plan WHERE wave = {i - 1}) GROUP BY ex_id),
 c{i} AS MATERIALIZED (SELECT ex_id, worker, {duck_coefficient('svm')} AS c FROM d{i} JOIN labels USING (ex_id) JOIN plan USING (ex_id)),
 h{i} AS MATERIALIZED (SELECT worker, idx, {_PAGE} AS key, -{ALPHA!r} * sum(c * val) AS w FROM cells JOIN c{i} USING (ex_id) WHERE c <> 0 GROUP BY 1, 2, 3),
 g{i} AS MATERIALIZED (SELECT idx, w FROM h{i} JOIN (SELECT key, max(worker) AS worker FROM h{i} GROUP BY key) AS l USING (key, worker)),
 v{i} AS MATERIALIZED (SELECT coalesce(a.idx, b.idx) AS idx, coalesce(a.w, 0.0) + coalesce(b.w, 0.0) AS w FROM v{i - 1} AS a FULL JOIN g{i} AS b ON a.idx = b.idx)"""


@query("stale_overwrite_epoch", f"WITH {DUCK['basket']}, {plan_sql(1024, 4)}, {_ZERO}, " + ", ".join(_stale_sql(i) for i in range(1, 5)) + " SELECT idx, round(w, 6) + 0.0 AS w FROM v4")
def stale_overwrite_epoch(spark, sf):
    """The ablation over every wave of an epoch."""
    pages = page_map(spark)
    return one_epoch(*WORKLOADS["basket"](spark, sf), 1024, 4, "svm", lambda *wave: train.stale_wave_step(*wave, pages))


@query("averaging_1epoch", f"""WITH {DUCK['text']}, {plan_sql(1, 4)}, g AS (SELECT worker, idx, sum(CASE WHEN 0 < 1 THEN -label ELSE 0 END * val) AS g FROM cells JOIN labels USING (ex_id) JOIN plan USING (ex_id) GROUP BY 1, 2)
 SELECT idx, round(sum(g) * {-ALPHA / 4!r}, 6) + 0.0 AS w FROM g GROUP BY idx""")
def averaging_1epoch(spark, sf):
    cells, labels = WORKLOADS["text"](spark, sf)
    return train.fit_averaging(cells, labels, "svm", 4, 1, ALPHA).select("idx", R6(F.col("w")).alias("w"))


def _averaging_sql(epochs: int) -> str:
    """Local models of four workers, averaged after each epoch; an index that a worker lacks counts with the value before."""
    steps = []
    for i in range(1, epochs + 1):
        steps.append(
            f"""{plan_sql(1, 4, name=f'p{i}', epoch=i - 1)}, d{i} AS MATERIALIZED (SELECT ex_id, sum(val * coalesce(w, 0.0)) AS dot FROM cells LEFT JOIN v{i - 1} USING (idx) GROUP BY ex_id),
 c{i} AS MATERIALIZED (SELECT ex_id, worker, {duck_coefficient('svm')} AS c FROM d{i} JOIN labels USING (ex_id) JOIN p{i} USING (ex_id)),
 g{i} AS MATERIALIZED (SELECT idx, {-ALPHA / 4!r} * sum(c * val) AS w FROM cells JOIN c{i} USING (ex_id) WHERE c <> 0 GROUP BY idx),
 v{i} AS MATERIALIZED (SELECT coalesce(a.idx, b.idx) AS idx, coalesce(a.w, 0.0) + coalesce(b.w, 0.0) AS w FROM v{i - 1} AS a FULL JOIN g{i} AS b ON a.idx = b.idx)"""
        )
    return f"WITH {DUCK['text']}, {_ZERO}, " + ", ".join(steps) + f" SELECT idx, round(w, 6) + 0.0 AS w FROM v{epochs}"


@query("averaging_3epochs", _averaging_sql(3))
def averaging_3epochs(spark, sf):
    cells, labels = (cut(x) for x in WORKLOADS["text"](spark, sf))
    fitted = train.CoAccessTrainer(method="averaging", workers=4, epochs=3).fit(cells, labels, evaluate=False)
    return fitted.model.select("idx", R6(F.col("w")).alias("w"))


# ---- factor model ---------------------------------------------------------------------------------

_RATINGS = "t AS MATERIALIZED (SELECT user_id AS row_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS col_id, avg(value) / 50 AS rating FROM events GROUP BY 1, 2)"


def _side(side: str, column: str) -> str:
    value = duck_int(f"'{side}|' || id || '|' || k || '|42'")
    return f"{side} AS MATERIALIZED (SELECT id, k, ({value} % 1024) / 2048.0::DOUBLE AS v FROM (SELECT DISTINCT {column} AS id FROM t) AS d, (SELECT unnest(range(0, 4)) AS k) AS p)"


_FACTORS = f"WITH {_RATINGS}, {_side('L', 'row_id')}, {_side('R', 'col_id')}, e AS MATERIALIZED (SELECT row_id, col_id, sum(L.v * R.v) - any_value(rating) AS e FROM t JOIN L ON L.id = row_id JOIN R ON R.id = col_id AND R.k = L.k GROUP BY 1, 2)"


@query("factor_loss", f"{_FACTORS} SELECT round(sum(0.5 * e * e), 6) AS loss FROM e")
def factor_loss(spark, sf):
    ratings = workloads.d_ratings(spark, sf)
    return factor.factor_loss(ratings, *factor.start_all(ratings, 4)).select(R6(F.col("loss")).alias("loss"))


@query("factor_step", f"""{_FACTORS}, gl AS (SELECT row_id AS id, R.k, sum(e * R.v) AS g FROM e JOIN R ON R.id = col_id GROUP BY 1, 2), gr AS (SELECT col_id AS id, L.k, sum(e * L.v) AS g FROM e JOIN L ON L.id = row_id GROUP BY 1, 2)
 SELECT 'L' AS side, L.id, CAST(L.k AS INTEGER) AS k, round(L.v - 0.0625 * gl.g, 6) + 0.0 AS w FROM L JOIN gl ON L.id = gl.id AND L.k = gl.k
 UNION ALL SELECT 'R', R.id, CAST(R.k AS INTEGER), round(R.v - 0.0625 * gr.g, 6) + 0.0 FROM R JOIN gr ON R.id = gr.id AND R.k = gr.k""")
def factor_step(spark, sf):
    ratings = workloads.d_ratings(spark, sf)
    left, right = factor.factor_wave(ratings, *factor.start_all(ratings, 4), 1 / 16)
    flat = lambda df, s: df.select(F.lit(s).alias("side"), "id", F.posexplode("f").alias("k", "w"))
    return flat(left, "L").unionByName(flat(right, "R")).select("side", "id", "k", R6(F.col("w")).alias("w"))


def _factor_waves_sql(waves: int) -> str:
    """Every wave of an epoch of 4096 ratings each (two at sf0.01), unrolled."""
    parts = [f"o AS MATERIALIZED (SELECT *, {duck_int("row_id || '|' || col_id || '|42|0'")} % CAST(ceil((SELECT count(*) FROM t) / 4096.0) AS BIGINT) AS wave FROM t)", "L0 AS MATERIALIZED (SELECT * FROM L)", "R0 AS MATERIALIZED (SELECT * FROM R)"]
    for i in range(1, waves + 1):
        l, r = f"L{i - 1}", f"R{i - 1}"
        parts.append(f"e{i} AS MATERIALIZED (SELECT row_id, col_id, sum({l}.v * {r}.v) - any_value(rating) AS e FROM o JOIN {l} ON {l}.id = row_id JOIN {r} ON {r}.id = col_id AND {r}.k = {l}.k WHERE wave = {i - 1} GROUP BY 1, 2)")
        for side, own, other, key, far in (("L", l, r, "row_id", "col_id"), ("R", r, l, "col_id", "row_id")):
            g = f"SELECT {key} AS id, x.k, sum(e * x.v) AS g FROM e{i} JOIN {other} AS x ON x.id = {far} GROUP BY 1, 2"
            parts.append(f"{side}{i} AS MATERIALIZED (SELECT a.id, a.k, a.v - 0.015625 * coalesce(g, 0.0) AS v FROM {own} AS a LEFT JOIN ({g}) AS q ON a.id = q.id AND a.k = q.k)")
    sides = " UNION ALL ".join(f"SELECT '{s}' AS side, id, CAST(k AS INTEGER) AS k, round(v, 6) + 0.0 AS w FROM {s}{waves}" for s in "LR")
    return f"WITH {_RATINGS}, {_side('L', 'row_id')}, {_side('R', 'col_id')}, " + ", ".join(parts) + " " + sides


def factor_epoch(spark, sf, method: str) -> DataFrame:
    trainer = train.CoAccessTrainer(task="factor", method=method, rank=4, workers=8, batch_size=512, epochs=1, step=lambda k: 1 / 64)
    model = trainer.fit(workloads.d_ratings(spark, sf), evaluate=False).model
    return model.select("side", "id", F.posexplode("f").alias("k", "w")).select("side", "id", "k", R6(F.col("w")).alias("w"))


query("factor_epoch_co_access", _factor_waves_sql(2))(lambda spark, sf: factor_epoch(spark, sf, "co_access"))
query("factor_epoch_per_index", _factor_waves_sql(2))(lambda spark, sf: factor_epoch(spark, sf, "per_index"))


@query("factor_requests_by_threads", f"""WITH {_RATINGS}, n AS (SELECT unnest([1, 2, 4, 8, 16]) AS threads),
 o AS (SELECT threads, row_id, col_id, {duck_int("row_id || '|' || col_id || '|42|0'")} % CAST(ceil((SELECT count(*) FROM t) / (64.0 * threads)) AS BIGINT) AS wave FROM t, n),
 p AS (SELECT threads, wave, count(*) AS n, count(DISTINCT row_id) AS r, count(DISTINCT col_id) AS c FROM o GROUP BY 1, 2)
 SELECT CAST(threads AS INTEGER) AS threads, CAST(sum(n) * 2000 AS BIGINT) AS per_index, CAST(sum(n) * 2 AS BIGINT) AS composite, CAST(sum(r + c) AS BIGINT) AS shared FROM p GROUP BY threads""")
def factor_requests_by_threads(spark, sf):
    """Store calls for an epoch of ratings at rank 1000: the baseline stays, composite keys need two a rating, sharing falls with the workers."""
    ratings, out = cut(workloads.d_ratings(spark, sf)), None
    for t in (1, 2, 4, 8, 16):
        one = factor.factor_requests(factor.rating_order(ratings, 64 * t), 1000).select(F.lit(t).alias("threads"), "per_index", "composite", "shared")
        out = one if out is None else out.unionByName(one)
    return out


@query("factor_requests", f"""WITH {_RATINGS}, o AS (SELECT *, {duck_int("row_id || '|' || col_id || '|42|0'")} % CAST(ceil((SELECT count(*) FROM t) / 512.0) AS BIGINT) AS wave FROM t),
 p AS (SELECT wave, count(*) AS n, count(DISTINCT row_id) AS r, count(DISTINCT col_id) AS c FROM o GROUP BY wave)
 SELECT CAST(sum(n) * 2000 AS BIGINT) AS per_index, CAST(sum(n) * 2 AS BIGINT) AS composite, CAST(sum(r + c) AS BIGINT) AS shared FROM p""")
def factor_requests(spark, sf):
    return factor.factor_requests(factor.rating_order(cut(workloads.d_ratings(spark, sf)), 512), 1000)


# ---- measures over given rows, streams, experiments ------------------------------------------------

_VALUES = """t AS MATERIALIZED (SELECT user_id AS run, CASE WHEN event_type IN ('purchase', 'signup') THEN 'co_access' ELSE 'per_index' END AS method, CASE WHEN k % 2 = 0 THEN 1 ELSE 8 END AS threads,
 row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS epoch, k::DOUBLE AS loss, floor(value) + 1.0::DOUBLE AS secs FROM (SELECT *, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events) AS q)"""


def _runs(spark, sf):
    """The event log as metric rows: a user's events are the epochs of a run, the type says by which method, k on how many threads and with what loss.

    Seconds are whole numbers, so their sums are exact in any order.
    """
    rows = load(spark, sf, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    method = F.when(F.col("event_type").isin("purchase", "signup"), "co_access").otherwise("per_index")
    threads = F.when(F.col("k") % 2 == 0, 1).otherwise(8)
    epoch = F.row_number().over(Window.partitionBy("user_id").orderBy("event_id"))
    return rows.select(F.col("user_id").alias("run"), method.alias("method"), threads.alias("threads"), epoch.alias("epoch"), F.col("k").cast("double").alias("loss"), (F.floor("value") + 1.0).alias("secs"))


@query("time_to_loss", f"WITH {_VALUES}, a AS (SELECT *, sum(secs) OVER (PARTITION BY run, method, threads ORDER BY epoch) AS total FROM t) SELECT method, threads, min(CASE WHEN loss <= 5.0 THEN total END) AS secs FROM a GROUP BY 1, 2")
def time_to_loss(spark, sf):
    return measure.time_to_loss(_runs(spark, sf), 5.0)


@query("speedup", f"""WITH {_VALUES}, i AS (SELECT method, threads, avg(secs) AS secs FROM t GROUP BY 1, 2)
 SELECT i.method, i.threads, round((SELECT secs FROM i WHERE method = 'per_index' AND threads = 1) / i.secs, 6) AS speedup, round(o.secs / i.secs, 6) AS self_speedup FROM i JOIN i AS o ON o.method = i.method AND o.threads = 1""")
def speedup(spark, sf):
    return measure.speedup(measure.time_per_iteration(_runs(spark, sf)))


@query("stream_daily_counts", "SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_daily_counts(spark, sf):
    """Batch twin of the streamed daily counts (tests run both)."""
    events = load(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return online.daily_counts(events).select(F.col("window.start").cast("timestamp_ntz").alias("day"), "event_type", "n")


@query("stream_online_fit")
def stream_online_fit(spark, sf):
    """Model after the whole event stream has been seen once, wave by micro-batch."""
    import uuid

    from coaccess.session import checkpoint_dir
    from coaccess.sources.formats import stream_events

    root = f"{checkpoint_dir(spark)}/online-{uuid.uuid4().hex}"
    table = store.ModelTable.create(spark.createDataFrame([], "idx long, w double"), f"{root}/model")
    online.stream_fit(workloads.d_stream(stream_events(spark, sf)).drop("ts"), table, f"{root}/progress").awaitTermination()
    return table.read()


@query("sketch_quality")
def sketch_quality(spark, sf):
    return measure.sketch_quality(WORKLOADS["text"](spark, sf)[0], 100, 10_000)


@query("uda_count_min_total", f"WITH {DUCK['basket']} SELECT CAST(r AS INTEGER) AS row, count(*) AS total FROM cells, (VALUES (0), (1), (2), (3)) AS t(r) GROUP BY r")
def uda_count_min_total(spark, sf):
    found = uda.count_min_aggregate().run(WORKLOADS["basket"](spark, sf)[0].select("idx"))
    return found.groupBy("row").agg(F.sum("n").alias("total"))


def _flagship_sql(waves: int) -> str:
    """Learned map, every wave of the epoch, and the store calls of both methods (``waves`` covers sf0.01)."""
    steps = ", ".join(step_sql(i, "svm", ALPHA, f"wave = {i - 1}") for i in range(1, waves + 1))
    used = f"SELECT k.ex_id, k.idx, k.key, batch, wave FROM keyed AS k JOIN plan ON k.ex_id = plan.ex_id"
    hit = " UNION ALL ".join(f"SELECT ex_id FROM c{i} WHERE c <> 0" for i in range(1, waves + 1))
    return (
        rounds_sql(ROUNDS) + f""", {_KEYED}, {plan_sql(64, 8)}, {_ZERO}, {steps}, u AS MATERIALIZED ({used}), h AS MATERIALIZED ({hit}),
 f AS (SELECT ex_id, sum(val * coalesce(w, 0.0)) AS dot FROM cells LEFT JOIN v{waves} USING (idx) GROUP BY ex_id),
 l AS (SELECT round(sum({duck_loss('svm', 'coalesce(dot, 0.0)')}), 6) AS loss FROM labels LEFT JOIN f USING (ex_id)),
 p AS (SELECT count(DISTINCT batch || '|' || idx) AS by_index, count(DISTINCT batch || '|' || key) AS by_key FROM u WHERE ex_id IN (SELECT ex_id FROM h)),
 a AS (SELECT count(*) AS nnz, count(DISTINCT wave || '|' || key) AS shared, count(DISTINCT batch || '|' || key) AS directory FROM u)
 SELECT 'per_index' AS method, loss, nnz AS gets, 0::BIGINT AS refreshes, by_index AS puts, 0::BIGINT AS pushes FROM l, p, a
 UNION ALL SELECT 'co_access', loss, shared, by_key, by_key, directory - shared FROM l, p, a"""
    )


@query("flagship_training", _flagship_sql(2))
def flagship_training(spark, sf):
    """Both methods on their stores: the same loss, and the store calls that each has made in an epoch of the text workload."""
    with text_on_disk(spark, sf) as (cells, labels):
        index_map, out = partition.greedy_local(cut(stats.prune(cells, stats.top_k_exact(cells, K))), RHO)[0], None
        for method in ("per_index", "co_access"):
            metrics = train.CoAccessTrainer(task="svm", method=method, workers=8, batch_size=64, epochs=1).fit(cells, labels, index_map).metrics
            one = metrics.select("method", R6(F.col("loss")).alias("loss"), "gets", "refreshes", "puts", "pushes")
            out = one if out is None else out.unionByName(one)
            release(spark)  # the next method deals its examples when the shuffles of this one are gone
    return out
