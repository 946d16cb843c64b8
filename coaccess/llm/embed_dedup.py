"""Near-duplicate embeddings by NN-descent (operator 9).

Equal vectors are one class, and the graph is built over classes. Each class starts with the nearest of its
neighbours in a few orders by random projections; rounds of neighbours-of-neighbours joins then improve the
lists, looking only at pairs of which one is new. Where a list is saturated (all its entries reach the
threshold) its component is covered with balls, every vector of another component that can lie within reach of a
ball is compared with the ball's members, and components that link are joined; the lists are then enlarged to the
joined component, in tiles that give counts and no pairs. A bounded set of audit queries is compared with all rows;
while the recall of lists that have not seen its edges is short of ``recall``, lists are doubled and rounds go on.
Threshold edges give links and components.

Vectors travel as 32-bit floats, cosines are double. Defined results: vectors that are null, zero, or hold null or
non-finite components link with nothing, and so do vectors of other lengths with each other; rows with null id
get no component; repeated rows count as vectors of their own; an empty table gives an empty table; other columns
are not carried.
"""

from __future__ import annotations

import logging

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coaccess.llm.common import cut, load
from coaccess.llm.components import components

#: Orders by random projection, rows compared together in an order, sign bits ahead of the projection.
ORDERS, BLOCK, BITS = 6, 256, 10
#: Rows of one tile when a saturated list is enlarged, and balls that are compared with all rows in one job.
TILE, BALLS = 1024, 8192
EDGE = "u long, v long, s double"


def unit(vectors: pa.Array) -> np.ndarray:
    """Rows scaled to length 1 in double precision; shorter ones (which meet no longer ones) are padded."""
    lengths = np.asarray(pa.compute.list_value_length(vectors))
    flat = np.asarray(vectors.flatten(), np.float64)
    x = np.zeros((len(lengths), lengths.max(initial=0)))
    x[np.arange(x.shape[1]) < lengths[:, None]] = flat
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def runs(keys: np.ndarray) -> list[tuple[int, int]]:
    """[start, end) of runs of equal keys."""
    if not len(keys):
        return []
    cuts = np.flatnonzero(keys[1:] != keys[:-1]) + 1
    return list(zip([0, *cuts], [*cuts, len(keys)], strict=True))


def groups(batches, keys: list[str]):
    """Whole groups, as tables, of batches that arrive sorted by ``keys``; several small groups come together."""
    held = None
    for batch in batches:
        table = pa.Table.from_batches([batch])
        held = table if held is None else pa.concat_tables([held, table])
        if held.num_rows < 4096:
            continue
        marks = [np.asarray(held.column(k)) for k in keys]
        same = np.ones(held.num_rows - 1, bool)
        for m in marks:
            same &= m[1:] == m[:-1]
        cuts = np.flatnonzero(~same)
        if len(cuts):
            yield held.slice(0, cuts[-1] + 1)
            held = held.slice(cuts[-1] + 1)
    if held is not None and held.num_rows:
        yield held


def pairs_batch(u, v, s) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64()), pa.array(s, pa.float64())], names=["u", "v", "s"])


def classes(vectors: DataFrame, key: str, column: str) -> DataFrame:
    """``id`` (smallest of the class), ``vec``, ``size`` for every distinct valid vector."""
    valid = f"size({column}) > 0 and not exists({column}, x -> x is null or isnan(x) or abs(x) = double('infinity')) and exists({column}, x -> x != 0)"
    rows = vectors.where(f"{key} is not null and {column} is not null").where(valid)
    rows = rows.select(F.col(key).cast("long").alias("id"), F.transform(column, lambda x: F.when(x == 0, F.lit(0.0)).otherwise(x).cast("float")).alias("vec"))
    return rows.groupBy("vec").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("size")).select("id", "vec", "size")


def starting_lists(nodes: DataFrame, k: int, seed: int) -> DataFrame:
    """Edges to the ``k`` nearest of the rows that stand close in each of the orders."""

    def project(batches):
        for batch in batches:
            ids, vectors = np.asarray(batch.column(0)), batch.column(1)
            lengths = np.asarray(pa.compute.list_value_length(vectors))
            for width in np.unique(lengths):
                at = np.flatnonzero(lengths == width)
                part = vectors.take(pa.array(at))
                x = unit(part)
                for order in range(ORDERS):
                    planes = np.random.default_rng((seed, order, int(width))).standard_normal((int(width), BITS + 1))
                    y = x @ planes
                    bits = ((y[:, :BITS] > 0) * (1 << np.arange(BITS))).sum(1)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(at), order * 100_000 + int(width) % 100_000, np.int64)), pa.array(bits.astype(np.int64)), pa.array(y[:, BITS]), pa.array(ids[at]), part],
                        names=["band", "bits", "place", "id", "vec"],
                    )

    def nearest(batches):
        for batch in batches:
            band, ids, vectors = np.asarray(batch.column(0)), np.asarray(batch.column(3)), batch.column(4)
            for start, end in runs(band):
                for a in range(start, end, BLOCK // 2):
                    b = min(end, a + BLOCK)
                    x = unit(vectors.slice(a, b - a))
                    s = x @ x.T
                    np.fill_diagonal(s, -2)
                    m = min(k, b - a - 1)
                    if m > 0:
                        top = np.argpartition(-s, m - 1, axis=1)[:, :m]
                        yield pairs_batch(np.repeat(ids[a:b], m), ids[a:b][top].ravel(), np.take_along_axis(s, top, 1).ravel())
                    if b == end:
                        break

    placed = nodes.select("id", "vec").mapInArrow(project, "band long, bits long, place double, id long, vec array<float>")
    dealt = placed.repartitionByRange("band", "bits", "place").sortWithinPartitions("band", "bits", "place", "id")
    return dealt.mapInArrow(nearest, EDGE)


def shorten(edges: DataFrame, k: int) -> DataFrame:
    """Best ``k`` edges of each vertex; ``fresh`` is true when an edge is not in any older list."""
    once = edges.groupBy("u", "v").agg(F.max("s").alias("s"), F.min("fresh").alias("fresh"))
    order = Window.partitionBy("u").orderBy(F.desc("s"), "v")
    return once.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= k).drop("_n")


def join_lists(lists: DataFrame, nodes: DataFrame, k: int) -> DataFrame:
    """Pairs that meet in some vertex's neighbourhood, one of them new, and that beat a current list."""
    floor = lists.groupBy("u").agg(F.min("s").alias("_low"), F.count(F.lit(1)).alias("_k"))
    floor = floor.select(F.col("u").alias("id"), F.when(F.col("_k") >= k, F.col("_low")).otherwise(F.lit(-2.0)).alias("low"))
    back = lists.withColumn("_n", F.row_number().over(Window.partitionBy("v").orderBy(F.desc("fresh"), F.desc("s"), "u"))).where(F.col("_n") <= k)
    around = lists.select(F.col("u").alias("at"), F.col("v").alias("id"), "fresh").unionByName(back.select(F.col("v").alias("at"), F.col("u").alias("id"), "fresh"))
    own = lists.select(F.col("u").alias("at")).distinct().select("at", F.col("at").alias("id"), F.lit(False).alias("fresh"))
    around = around.unionByName(own).groupBy("at", "id").agg(F.max("fresh").alias("fresh"))
    busy = around.groupBy("at").agg(F.max("fresh").alias("_any")).where("_any").select("at")
    around = around.join(busy, "at", "left_semi")
    carried = nodes.select("id", "vec").join(floor, "id", "left").withColumn("low", F.coalesce("low", F.lit(-2.0)))
    rows = around.join(carried, "id").select("at", "id", "fresh", "low", "vec")
    dealt = rows.repartition("at").sortWithinPartitions("at")

    def meet(batches):
        for table in groups(batches, ["at"]):
            at, ids = np.asarray(table.column("at")), np.asarray(table.column("id"))
            fresh, low = np.asarray(table.column("fresh")), np.asarray(table.column("low"))
            x = unit(table.column("vec").combine_chunks())
            out: list[tuple] = []
            for a, b in runs(at):
                s = x[a:b] @ x[a:b].T
                good = (s > low[a:b, None]) & (fresh[a:b, None] | fresh[None, a:b])
                np.fill_diagonal(good, False)
                i, j = np.nonzero(good)
                out.append((ids[a + i], ids[a + j], s[i, j]))
            if out:
                yield pairs_batch(*map(np.concatenate, zip(*out, strict=True)))

    return dealt.mapInArrow(meet, EDGE)


def audit(nodes: DataFrame, threshold: float, queries: int) -> DataFrame:
    """All threshold edges of ``queries`` classes (smallest hash first), by comparing them with every row."""
    picked = nodes.orderBy(F.xxhash64("id"), "id").limit(queries).select("id", "vec").collect()  # bounded by ``queries``
    by_width: dict[int, list] = {}
    for r in picked:
        by_width.setdefault(len(r["vec"]), []).append(r)
    blocks = {w: (np.array([r["id"] for r in rows]), unit(pa.array([r["vec"] for r in rows], pa.list_(pa.float32())))) for w, rows in by_width.items()}
    shipped = nodes.sparkSession.sparkContext.broadcast(blocks)

    def compare(batches):
        for batch in batches:
            ids, vectors = np.asarray(batch.column(0)), batch.column(1)
            lengths = np.asarray(pa.compute.list_value_length(vectors))
            for width, (q, y) in shipped.value.items():
                at = np.flatnonzero(lengths == width)
                for a in range(0, len(at), 4096):
                    some = at[a : a + 4096]
                    s = y @ unit(vectors.take(pa.array(some))).T
                    i, j = np.nonzero(s >= threshold)
                    keep = q[i] != ids[some][j]
                    yield pairs_batch(q[i][keep], ids[some][j][keep], s[i, j][keep])

    return nodes.select("id", "vec").mapInArrow(compare, EDGE)


def tiles(members: DataFrame) -> DataFrame:
    """``members`` with ``_tiles`` of their component and their own tile ``_t``."""
    sizes = members.groupBy("component").agg(F.ceil(F.count(F.lit(1)) / F.lit(TILE)).cast("int").alias("_tiles"))
    return members.join(sizes, "component").withColumn("_t", F.pmod(F.xxhash64("id"), F.col("_tiles")).cast("int"))


def balls(x: np.ndarray, reach: float) -> list[tuple[np.ndarray, np.ndarray, float]]:
    """(rows, centre, radius as an angle) of groups of unit vectors, halved until no radius exceeds ``reach``."""
    out, todo = [], [np.arange(len(x))]
    while todo:
        at = todo.pop()
        centre = x[at].sum(0)
        norm = np.linalg.norm(centre)
        centre = centre / norm if norm > 1e-9 else x[at[0]]
        cosine = np.clip(x[at] @ centre, -1, 1)
        radius = float(np.arccos(cosine.min()))
        if radius <= reach or len(at) == 1:
            out.append((at, centre, radius))
            continue
        a = x[at[cosine.argmin()]]
        b = x[at[(x[at] @ a).argmin()]]
        left = x[at] @ a >= x[at] @ b
        if left.all() or not left.any():
            left = np.arange(len(at)) < len(at) // 2
        todo += [at[left], at[~left]]
    return out


def outward(nodes: DataFrame, reach: DataFrame, full: DataFrame, threshold: float) -> DataFrame:
    """``a, b``: components of which one is in ``full`` and that a threshold edge links.

    Angles obey the triangle inequality, so a vector further from a ball's centre than the radius and the
    threshold's angle links with none of its members; all others are compared. Driver state: ``BALLS`` centres.
    """
    spark, angle = nodes.sparkSession, float(np.arccos(np.clip(threshold, -1, 1)))
    members = tiles(reach.join(full, "component", "left_semi").join(nodes.select("id", "vec"), "id").select("component", "id", "vec"))
    dealt = members.select("component", F.col("_t").alias("t"), "id", "vec").repartition("component", "t").sortWithinPartitions("component", "t", "id")

    def cover(batches):
        for table in groups(batches, ["component", "t"]):
            c, t, ids = (np.asarray(table.column(n)) for n in ("component", "t", "id"))
            vectors = table.column("vec").combine_chunks()
            starts = np.flatnonzero(np.r_[True, (c[1:] != c[:-1]) | (t[1:] != t[:-1])])
            for a, b in zip(starts, [*starts[1:], len(c)], strict=True):
                part = vectors.slice(a, b - a)
                width = int(np.asarray(pa.compute.list_value_length(part))[0])
                for at, centre, radius in balls(unit(part), angle):
                    heads = [centre[:width], *[None] * (len(at) - 1)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(at), ids[a + at].min())), pa.array(c[a + at]), part.take(pa.array(at)), pa.array(heads, pa.list_(pa.float64())), pa.array(np.full(len(at), radius))],
                        names=["ball", "component", "vec", "centre", "radius"],
                    )

    held = cut(dealt.mapInArrow(cover, "ball long, component long, vec array<float>, centre array<double>, radius double"))
    centres = held.where("centre is not null")
    parts = -(-centres.count() // BALLS)
    placed = nodes.join(reach, "id", "left").select(F.coalesce("component", "id").alias("component"), "vec")
    placed = cut(placed) if parts else placed
    found = None
    for part in range(parts):
        by_width: dict[int, list] = {}
        for r in centres.where(F.pmod(F.xxhash64("ball"), F.lit(parts)) == part).select("ball", "component", "centre", "radius").collect():
            by_width.setdefault(len(r["centre"]), []).append(r)
        blocks = {w: (np.array([r["ball"] for r in rows]), np.array([r["component"] for r in rows]), np.array([r["centre"] for r in rows]), np.array([r["radius"] for r in rows])) for w, rows in by_width.items()}
        shipped = spark.sparkContext.broadcast(blocks)

        def near(batches, shipped=shipped):  # runs only before ``destroy`` below
            for batch in batches:
                component, vectors = np.asarray(batch.column(0)), batch.column(1)
                lengths = np.asarray(pa.compute.list_value_length(vectors))
                for width, (ball, own, centre, radius) in shipped.value.items():
                    at = np.flatnonzero(lengths == width)
                    for a in range(0, len(at), 1024):
                        some = at[a : a + 1024]
                        s = unit(vectors.take(pa.array(some))) @ centre.T
                        close = s >= np.cos(np.minimum(radius + angle + 1e-6, np.pi))[None, :]
                        i, j = np.nonzero(close & (component[some][:, None] != own[None, :]))
                        if len(i):
                            yield pa.RecordBatch.from_arrays([pa.array(ball[j]), pa.array(component[some][i]), vectors.take(pa.array(some[i]))], names=["ball", "component", "vec"])

        asked = cut(placed.mapInArrow(near, "ball long, component long, vec array<float>"))
        lots = asked.groupBy("ball").agg(F.ceil(F.count(F.lit(1)) / F.lit(TILE)).cast("int").alias("_lots"))
        dealt = asked.join(lots, "ball").select("ball", F.pmod(F.xxhash64("vec"), F.col("_lots")).cast("int").alias("lot"), F.lit(True).alias("other"), "component", "vec")
        inner = held.join(lots, "ball").select("ball", F.explode(F.expr("sequence(0, _lots - 1)")).alias("lot"), F.lit(False).alias("other"), "component", "vec")

        def compare(batches):
            for table in groups(batches, ["ball", "lot"]):
                ball, lot, other, c = (np.asarray(table.column(n)) for n in ("ball", "lot", "other", "component"))
                x = unit(table.column("vec").combine_chunks())
                starts = np.flatnonzero(np.r_[True, (ball[1:] != ball[:-1]) | (lot[1:] != lot[:-1])])
                for a, b in zip(starts, [*starts[1:], len(c)], strict=True):
                    m = a + int(np.searchsorted(other[a:b], True))
                    if a < m < b:
                        met = np.unique(c[m:b][(x[m:b] @ x[a:m].T >= threshold).any(1)])
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(met), c[a])), pa.array(met)], names=["a", "b"])

        rows = dealt.unionByName(inner).repartition("ball", "lot").sortWithinPartitions("ball", "lot", "other")
        links = cut(rows.mapInArrow(compare, "a long, b long").distinct())
        found = links if found is None else found.unionByName(links)
        shipped.destroy()
    return spark.createDataFrame([], "a long, b long") if found is None else found


def tiled_counts(members: DataFrame, threshold: float) -> DataFrame:
    """``id, n`` for ``members`` (component, id, vec, size): weight of the others of the component within reach.

    A component is dealt to tiles, every pair of tiles meets once, and only counts leave a meeting.
    """
    rows = tiles(members).withColumn("_o", F.explode(F.expr("sequence(0, _tiles - 1)")))
    rows = rows.select("component", F.least("_t", "_o").alias("i"), F.greatest("_t", "_o").alias("j"), F.col("_t").alias("t"), "id", "size", "vec")
    dealt = rows.repartition("component", "i", "j").sortWithinPartitions("component", "i", "j", "t", "id")

    def count(batches):
        for table in groups(batches, ["component", "i", "j"]):
            c, i, j, t = (np.asarray(table.column(x)) for x in ("component", "i", "j", "t"))
            ids, size = np.asarray(table.column("id")), np.asarray(table.column("size")).astype(np.float64)
            x = unit(table.column("vec").combine_chunks())
            starts = np.flatnonzero(np.r_[True, (c[1:] != c[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])])
            for a, b in zip(starts, [*starts[1:], len(c)], strict=True):
                if i[a] == j[a]:
                    near = x[a:b] @ x[a:b].T >= threshold
                    np.fill_diagonal(near, False)
                    n = near @ size[a:b]
                else:
                    m = a + int(np.searchsorted(t[a:b], j[a]))
                    near = x[a:m] @ x[m:b].T >= threshold
                    n = np.r_[near @ size[m:b], near.T @ size[a:m]]
                yield pa.RecordBatch.from_arrays([pa.array(ids[a:b]), pa.array(n.astype(np.int64))], names=["id", "n"])

    return dealt.mapInArrow(count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))


def with_audit(links: DataFrame, truth: DataFrame, joined: DataFrame, saturated: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Links, components and those that are enlarged, with the audit's edges."""
    more = truth.select("u", "v", "s").unionByName(truth.select(F.col("v").alias("u"), F.col("u").alias("v"), "s"))
    links = cut(links.unionByName(more).groupBy("u", "v").agg(F.max("s").alias("s")))
    reach = cut(components(links.select(F.col("u").alias("a"), F.col("v").alias("b")).unionByName(joined)))
    return links, reach, reach.join(saturated.select(F.col("u").alias("id")), "id", "left_semi").select("component").distinct()


def near_duplicates(
    vectors: DataFrame, threshold: float = 0.95, key: str = "vec_id", column: str = "embedding",
    k: int = 10, rounds: int = 6, recall: float = 0.98, queries: int = 256, seed: int = 11,
) -> tuple[DataFrame, list[float]]:
    """One row per vector (id, n_links, component_id, kept), and the recall that each audit measured."""
    nodes = cut(classes(vectors, key, column))
    n_nodes = nodes.count()
    found = starting_lists(nodes, k, seed).withColumn("fresh", F.lit(True))
    lists = cut(shorten(found, k))
    truth = cut(audit(nodes, threshold, queries))
    measured: list[float] = []
    while True:
        for _ in range(rounds):
            met = join_lists(lists, nodes, k).withColumn("fresh", F.lit(True))
            lists = cut(shorten(lists.withColumn("fresh", F.lit(False)).unionByName(met), k))
            if lists.where("fresh").count() <= 0.001 * k * max(1, n_nodes):
                break
        close = lists.where(F.col("s") >= threshold).select("u", "v", "s")
        # a saturated list stands for its whole component; elsewhere the list itself must hold the link
        links = cut(close.unionByName(close.select(F.col("v").alias("u"), F.col("u").alias("v"), "s")).groupBy("u", "v").agg(F.max("s").alias("s")))
        saturated = lists.groupBy("u").agg(F.min("s").alias("low"), F.count(F.lit(1)).alias("n")).where((F.col("low") >= threshold) & (F.col("n") >= k)).select("u")
        reach = cut(components(links.select(F.col("u").alias("a"), F.col("v").alias("b"))))
        full = cut(reach.join(saturated.select(F.col("u").alias("id")), "id", "left_semi").select("component").distinct())
        joined = cut(outward(nodes, reach, full, threshold))
        if not joined.isEmpty():
            # vertices of ``joined`` are smallest ids of components
            reach = cut(components(links.select(F.col("u").alias("a"), F.col("v").alias("b")).unionByName(joined)))
            full = cut(reach.join(saturated.select(F.col("u").alias("id")), "id", "left_semi").select("component").distinct())
        inside = truth.join(reach.select(F.col("id").alias("u"), F.col("component").alias("cu")), "u", "left").join(reach.select(F.col("id").alias("v"), F.col("component").alias("cv")), "v", "left")
        held = inside.join(full.select(F.col("component").alias("cu"), F.lit(True).alias("enlarged")), "cu", "left").join(links.select("u", "v", F.lit(True).alias("linked")), ["u", "v"], "left")
        right = F.coalesce(F.col("linked"), F.lit(False)) | (F.coalesce(F.col("enlarged"), F.lit(False)) & (F.col("cu") == F.col("cv")))
        total, hits = held.agg(F.count(F.lit(1)), F.sum(right.cast("long"))).first()
        measured.append((hits or 0) / total if total else 1.0)
        if measured[-1] >= recall or k >= n_nodes:
            break
        # the audit's edges stay out of the lists, so that the next recall is again one of lists that did not see them
        k *= 2
        lists = cut(shorten(lists.select("u", "v", "s").unionByName(starting_lists(nodes, k, seed + len(measured))).withColumn("fresh", F.lit(True)), k))
    logging.getLogger(__name__).log(logging.INFO if measured[-1] >= recall else logging.WARNING, "audited recall by round: %s, lists of %d", measured, k)
    # what the audit saw counts too; where the lists hold all of it, it would change nothing
    if hits != total and total:
        links, reach, full = with_audit(links, truth, joined, saturated)
    members = reach.join(full, "component", "left_semi").join(nodes, "id").select("component", "id", "vec", "size")
    counted = tiled_counts(members, threshold)
    listed = links.join(nodes.select(F.col("id").alias("v"), "size"), "v").groupBy(F.col("u").alias("id")).agg(F.sum("size").alias("m"))
    per_class = nodes.join(reach, "id", "left").join(counted, "id", "left").join(listed, "id", "left")
    per_class = per_class.select("vec", "size", F.coalesce("component", "id").alias("component"), F.coalesce("n", "m", F.lit(0)).alias("others"))
    plain = F.transform(column, lambda x: F.when(x == 0, F.lit(0.0)).otherwise(x).cast("float"))
    rows = vectors.select(F.col(key).alias(key), F.when(F.col(key).isNotNull(), plain).alias("vec"))
    out = rows.join(per_class, "vec", "left")
    component = F.coalesce("component", key).cast("long")
    return (
        out.select(
            key,
            F.coalesce(F.col("size") - 1 + F.col("others"), F.lit(0)).cast("long").alias("n_links"),
            component.alias("component_id"),
            F.coalesce(component == F.col(key), F.lit(True)).alias("kept"),
        ),
        measured,
    )


def op9_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(load(spark, sf_dir, "embeddings"))[0]


OP9_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE embedding IS NOT NULL),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v AS a JOIN v AS b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.95),
r AS (SELECT vec_id AS a, vec_id AS b FROM embeddings UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT m.a AS vec_id, CAST((SELECT count(*) FROM l WHERE l.a = m.a) AS BIGINT) AS n_links, m.c AS component_id, m.a = m.c AS kept
FROM (SELECT a, min(b) AS c FROM r GROUP BY a) AS m
"""
