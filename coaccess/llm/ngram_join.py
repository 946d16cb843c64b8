"""Exact similarity join on word shingles by universe partition and pigeonhole (operator 10).

Two documents link when their sets of ``WORDS``-word shingles reach the Jaccard threshold, so their sets differ
in at most H = floor((|r| + |s|) / 7) shingles at 0.75. Sets are banded by size (a band reaches from L to 2L);
a band cuts the universe of shingles into segments by hash. Of any H + 1 non-empty segments of r, one must be
the same in s. So a document writes a signature for each non-empty segment of its own band and, if its partners
may be smaller, of the band below; it then has to look into no more than H + 1 of them, and after the signatures
have been counted it takes the cheapest: those that nobody shares cost nothing, and a document with H + 1 of
those has no partner at all. Passages that many documents share fill few segments and are thus passed over.
A set with too few non-empty segments looks into its largest ones with one shingle deleted, on either side, which
counts double; if even that is too little (not seen on any data), it is compared with its whole band.

Texts that are equal are one class from the start. Candidates are checked exactly on the sets. Only components
are asked for, so pairs already known to be connected are not checked: each document first meets the member
of its signatures that most of them name. Pairs that are still apart are held against each other by parity
sketches, which bound their difference from below, and only those that pass are checked.

Defined results: a null text and one without words have the empty set and link with nothing; fewer than
``WORDS`` words are one shingle; rows that share a doc_id are one document (linked if any of its texts is);
rows with null doc_id link with nothing and get null results; an empty table gives an empty table; other columns
are not carried.
"""

from __future__ import annotations


import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coaccess.llm.common import CHUNK, cut, handing_back, keep_listed, kept, load, release, written
from coaccess.llm.components import components
from coaccess.llm.embed_dedup import groups

WORDS, THRESHOLD = 5, 75
#: Documents of one signature that meet at once.
TILE = 2048
#: Bits of a signature's tag: target of others' looks, looks itself, must look, band below; the rest is its slack.
TARGET, LOOKS, MUST, BELOW, TAG_BITS = 1, 2, 4, 8, 4
U = np.uint64
M1, M2, M3 = U(0x9E3779B97F4A7C15), U(0xC2B2AE3D27D4EB4F), U(0x165667B19E3779F9)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(30))) * M2
    x = (x ^ (x >> U(27))) * M3
    return x ^ (x >> U(31))


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


def shingles(text: str | None, known: WordHashes) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct shingles; words are what stands between ASCII white space."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return np.zeros(0, U)
    w = np.fromiter(map(known.__getitem__, words), U, len(words))
    width = min(WORDS, len(w))
    h = np.full(len(w) - width + 1, U(width))
    for i in range(width):
        h = (h + w[i : len(h) + i]) * M1
        h ^= h >> U(29)
    return np.unique(mix(h))


def band(n: int) -> int:
    """Lower end of the size band of ``n``."""
    return 1 << (n.bit_length() - 1)


def segments(low: int) -> int:
    """Segments of a band: more than the H + 1 of the largest sets that look into it, by more than ever stay empty."""
    return int(0.78 * low) + 6


def deletable(low: int) -> int:
    """How many segments of a band may be looked up with one shingle deleted."""
    return segments(low) if low < 64 else 2


def least_size(n: int) -> int:
    return -(-THRESHOLD * n // 100)


def farthest(total: int) -> int:
    """Largest difference of two linked sets whose sizes sum to ``total``."""
    return total * (100 - THRESHOLD) // (100 + THRESHOLD)


def cut_up(s: np.ndarray, low: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Non-empty segments, their starts in the reordered shingles, content sums, and the mixed shingles."""
    seg = (mix(s ^ U(low)) >> U(33)) % U(segments(low))
    order = np.argsort(seg, kind="stable")
    seg, mixed = seg[order], mix(s[order] + M1)
    starts = np.flatnonzero(np.r_[True, seg[1:] != seg[:-1]])
    return seg[starts], starts, np.add.reduceat(mixed, starts), mixed


def key_of(content: np.ndarray, seg: np.ndarray, low: int, deleted: bool) -> np.ndarray:
    return mix(content + seg * M2 + U((2 * low + deleted) * int(M1) & (1 << 64) - 1))


def signatures(s: np.ndarray) -> tuple[np.ndarray, np.ndarray, bool]:
    """Keys, tags, and whether the set has too few segments to be found by keys alone."""
    n, keys, tags, short = len(s), [], [], False
    own = band(n)
    below = own // 2 if own > 1 and least_size(n) <= own - 1 else 0
    for low, most in ((own, 2 * n), (below, n + own - 1)):
        if not low:
            continue
        need = farthest(most) + 1
        seg, starts, content, mixed = cut_up(s, low)
        role = TARGET | LOOKS if low == own else LOOKS | BELOW
        slack = max(0, len(seg) - need)
        keys.append(key_of(content, seg, low, False))
        tags.append(np.full(len(seg), slack << TAG_BITS | role, np.int64))
        sizes = np.diff(np.r_[starts, n])
        allowed = (seg < U(deletable(low))) & (sizes > 1)
        of = np.repeat(np.arange(len(seg)), sizes)
        if low == own:
            at = np.flatnonzero(allowed[of])
            keys.append(key_of(content[of[at]] - mixed[at], seg[of[at]], low, True))
            tags.append(np.full(len(at), TARGET, np.int64))
        if len(seg) < need:
            wanted = need - len(seg)
            chosen = sorted(np.flatnonzero(allowed), key=lambda i: -sizes[i])[:wanted]
            short |= len(chosen) < wanted
            up = np.zeros(len(seg), bool)
            up[chosen] = True
            at = np.flatnonzero(up[of])
            keys += [key_of(content[up], seg[up], low, True), key_of(content[of[at]] - mixed[at], seg[of[at]], low, False)]
            role = LOOKS | MUST | (0 if low == own else BELOW)
            tags += [np.full(int(up.sum()) + len(at), role, np.int64)]
    return np.concatenate(keys), np.concatenate(tags), short


def signature_rows(texts: DataFrame) -> DataFrame:
    """``key, id, tag`` of ``texts`` (id, text); a negative tag is -1 - 2 * size - (too few segments)."""

    def run(batches):
        known = kept("words", WordHashes)
        for batch in batches:
            ids, column = batch.column(0).to_pylist(), batch.column(1)
            for first in range(0, len(ids), CHUNK // 4):
                keys, tags, owners = [], [], []
                for i, text in zip(ids[first : first + CHUNK // 4], column.slice(first, CHUNK // 4).to_pylist(), strict=True):
                    s = shingles(text, known)
                    k, t, short = signatures(s) if len(s) else (np.zeros(0, U), np.zeros(0, np.int64), False)
                    own = np.array([xxhash.xxh64_intdigest(str(i).encode(), 7)], U)
                    keys += [k, own]
                    tags += [t, np.array([-1 - 2 * len(s) - short])]
                    owners.append((i, len(k) + 1))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.concatenate(keys).view(np.int64)),
                        pa.array(np.repeat([o[0] for o in owners], [o[1] for o in owners])),
                        pa.array(np.concatenate(tags)),
                    ],
                    names=["key", "id", "tag"],
                )

    return texts.select("id", "text").mapInArrow(handing_back(run), "key long, id long, tag long")


def shared_only(rows: DataFrame) -> DataFrame:
    """Signatures that stand more than once, and all sizes; one row is held between batches, whatever a key's count."""

    def run(batches):
        held, repeats = None, False  # the last row so far, and whether the one before it has its key
        for batch in batches:
            if held is not None:
                batch = pa.Table.from_batches([held, batch]).combine_chunks().to_batches()[0]
            if not batch.num_rows:
                continue
            key, tag = (np.asarray(batch.column(c)) for c in ("key", "tag"))
            equal = key[1:] == key[:-1]
            keep = np.r_[repeats, equal] | np.r_[equal, False] | (tag < 0)
            keep[-1] = False  # waits for its successor
            held, repeats = batch.slice(batch.num_rows - 1), bool(equal[-1]) if len(equal) else repeats
            yield batch.filter(pa.array(keep))
        if held is not None:
            yield held.filter(pa.array((np.asarray(held.column("tag")) < 0) | repeats))

    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(handing_back(run), rows.schema)


def parity_sketch(s: np.ndarray) -> np.ndarray:
    """Odd or even count of shingles in each of 2^k places, two to four for each shingle, packed to bytes.

    Two sets differ in at least as many shingles as their sketches differ in places, so a sketch can rule a pair out
    but never a link. Halves folded by exclusive or give the sketch of half the size.
    """
    places = max(64, 4 * band(max(len(s), 1)))
    odd = np.bincount((s >> U(20)).astype(np.int64) & (places - 1), minlength=places) & 1
    return np.packbits(odd.astype(np.uint8))


def fold(sketches: np.ndarray, width: int) -> np.ndarray:
    while sketches.shape[1] > width:
        half = sketches.shape[1] // 2
        sketches = sketches[:, :half] ^ sketches[:, half:]
    return sketches


def set_rows(texts: DataFrame) -> DataFrame:
    """``id, shingles`` (packed, sorted), ``n`` and ``sketch`` of ``texts`` (id, text)."""

    def run(batches):
        known = kept("words", WordHashes)
        for batch in batches:
            ids, column = batch.column(0), batch.column(1)
            for first in range(0, batch.num_rows, CHUNK // 4):
                sets = [shingles(t, known) for t in column.slice(first, CHUNK // 4).to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(first, CHUNK // 4),
                        pa.array([x.tobytes() for x in sets], pa.binary()),
                        pa.array([len(x) for x in sets], pa.int64()),
                        pa.array([parity_sketch(x).tobytes() for x in sets], pa.binary()),
                    ],
                    names=["id", "shingles", "n", "sketch"],
                )

    return texts.select("id", "text").mapInArrow(handing_back(run), "id long, shingles binary, n long, sketch binary")


def possible_pairs(rows: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs (a, b) of one signature that lie in different components and that neither size nor sketch rules out.

    ``rows``: key, id, looks (true: a document that looks, false: a target), component; ``sets`` has n and sketch. A
    signature's documents are dealt to tiles of bounded size, tiles meet pairwise, and only survivors leave a meeting.
    """
    count = lambda c: F.greatest(F.lit(1), F.ceil(F.sum(c.cast("int")) / TILE)).cast("int")
    tiles = rows.groupBy("key").agg(count(F.col("looks")).alias("_l"), count(~F.col("looks")).alias("_m"))
    rows = rows.join(tiles, "key")
    mine = F.pmod(F.xxhash64("id"), F.when(F.col("looks"), F.col("_l")).otherwise(F.col("_m"))).cast("int")
    rows = rows.withColumn("_mine", mine).withColumn("_theirs", F.explode(F.expr("sequence(0, case when looks then _m else _l end - 1)")))
    rows = rows.withColumn("i", F.when(F.col("looks"), F.col("_mine")).otherwise(F.col("_theirs")))
    rows = rows.withColumn("j", F.when(F.col("looks"), F.col("_theirs")).otherwise(F.col("_mine")))
    rows = rows.select("key", "i", "j", "looks", "id", "component").join(sets.select("id", "n", "sketch"), "id")
    dealt = rows.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")

    def run(batches):
        for table in groups(batches, ["key", "i", "j"]):
            key, i, j, looks, ids, component, n = (np.asarray(table.column(c)) for c in ("key", "i", "j", "looks", "id", "component", "n"))
            packed = table.column("sketch").to_pylist()
            starts = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])])
            found: set[tuple[int, int]] = set()
            for first, last in zip(starts, [*starts[1:], len(key)], strict=True):
                at = np.arange(first, last)
                lookers, targets = at[looks[at]], at[~looks[at]]
                for wide in {len(packed[x]) for x in lookers}:
                    some = np.array([x for x in lookers if len(packed[x]) == wide])
                    for other in {len(packed[x]) for x in targets}:
                        there = np.array([x for x in targets if len(packed[x]) == other])
                        width = min(wide, other)
                        a = fold(np.frombuffer(b"".join(packed[x] for x in some), np.uint8).reshape(len(some), -1), width)
                        b = fold(np.frombuffer(b"".join(packed[x] for x in there), np.uint8).reshape(len(there), -1), width)
                        words = (lambda x: np.ascontiguousarray(x).view(np.uint64))
                        a, b = words(a), words(b)
                        for k, row in enumerate(some):
                            # the larger set of a pair is the one whose look is sure to find the other
                            near = (component[there] != component[row]) & ((n[there] < n[row]) | ((n[there] == n[row]) & (ids[there] < ids[row])))
                            total = n[there] + n[row]
                            near &= np.minimum(n[there], n[row]) * 100 >= np.maximum(n[there], n[row]) * THRESHOLD
                            if near.any():
                                hit = there[near]
                                apart = np.bitwise_count(b[near] ^ a[k]).sum(1, dtype=np.int64)
                                hit = hit[apart <= total[near] * (100 - THRESHOLD) // (100 + THRESHOLD)]
                                found.update((min(ids[row], ids[x]), max(ids[row], ids[x])) for x in hit)
            if found:
                pairs = sorted(found)
                yield pa.RecordBatch.from_arrays([pa.array([int(p[k]) for p in pairs], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return dealt.mapInArrow(handing_back(run), "a long, b long").distinct()


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The ``pairs`` (a, b) that link. Each b's set is read once for the a's of one of its parts."""
    pairs = cut(pairs).withColumn("_part", F.pmod(F.xxhash64("a"), F.lit(16)).cast("int"))
    sets = sets.select("id", "shingles")
    mine = pairs.join(sets.withColumnRenamed("id", "a"), "a").select("b", "_part", F.lit(1).alias("_turn"), "a", "shingles")
    theirs = pairs.select("b", "_part").distinct().join(sets.withColumnRenamed("id", "b"), "b")
    theirs = theirs.select("b", "_part", F.lit(0).alias("_turn"), F.col("b").alias("a"), "shingles")
    dealt = mine.unionByName(theirs).repartition("b", "_part").sortWithinPartitions("b", "_part", "_turn", "a")

    def run(batches):
        b, there = None, []
        for batch in (whole.slice(i, CHUNK // 4) for whole in batches for i in range(0, whole.num_rows, CHUNK // 4)):
            links = []
            for rb, part, turn, a, packed in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                s = np.frombuffer(packed, U)
                if turn == 0:
                    there = [*there, s] if b == (rb, part) else [s]
                    b = (rb, part)
                    continue
                for t in there:
                    if least_size(max(len(s), len(t))) > min(len(s), len(t)) or not len(s):
                        continue
                    both = len(np.intersect1d(s, t, assume_unique=True))
                    if 100 * both >= THRESHOLD * (len(s) + len(t) - both):
                        links.append((a, rb))
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in (0, 1)], names=["a", "b"])

    return dealt.mapInArrow(handing_back(run), "a long, b long").distinct()


def similarity_join(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of ``docs``: ``doc_id, n_shingles, component_id``."""
    ids = docs.select(F.col(key).cast("long").alias("id"), F.md5(F.coalesce(F.col(text), F.lit(""))).alias("_digest")).where("id is not null")
    firsts = ids.groupBy("_digest").agg(F.min("id").alias("rep"))
    classes = written(ids.join(firsts, "_digest").select("id", "rep").distinct(), "classes")
    copies = classes.groupBy("id").agg(F.max((F.col("id") == F.col("rep")).cast("int")).alias("_own")).where("_own = 0").select("id")
    texts = docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text")).where("id is not null")
    # who is surely no copy needs no join, so only possible copies are shuffled with their texts
    texts = keep_listed(texts, "id", copies, listed=False)

    shared = written(shared_only(signature_rows(texts)), "signatures")
    target = F.col("tag").bitwiseAND(TARGET)
    sizes = shared.where("tag < 0").groupBy("id").agg(F.max(((-1 - F.col("tag")) / 2).cast("long")).alias("n_shingles"), F.max((-1 - F.col("tag")) % 2).alias("short"))

    signed = shared.where("tag >= 0")
    targets = signed.groupBy("key").agg(F.sum(target).alias("_targets")).where("_targets > 0")
    signed = signed.join(targets, "key")
    members = signed.where(target == TARGET).select("key", F.col("id").alias("member")).distinct()
    looks = signed.where(F.col("tag").bitwiseAND(LOOKS) > 0).withColumn("_others", F.col("_targets") - target).where("_others > 0")
    slack, side = F.shiftright("tag", TAG_BITS), F.col("tag").bitwiseAND(BELOW)
    plain = F.col("tag").bitwiseAND(MUST) == 0
    looks = looks.withColumn("_side", side)
    cheapest = Window.partitionBy("id", "_side").orderBy(F.col("tag").bitwiseAND(MUST), "_others", "key")
    busy = F.sum(plain.cast("int")).over(Window.partitionBy("id", "_side"))
    looks = looks.withColumn("_i", F.row_number().over(cheapest)).withColumn("_busy", busy)
    looks = written(looks.where(~plain | (F.col("_i") <= F.col("_busy") - slack)).select("key", "id").distinct(), "looks")
    members = written(members.join(looks.select("key").distinct(), "key", "left_semi"), "members")

    ends = members.groupBy("key").agg(F.min("member").alias("_least"))
    met = looks.join(ends, "key")
    named = met.groupBy("id", "_least").agg(F.count(F.lit(1)).alias("_votes")).where("id != _least")
    first = named.groupBy("id").agg(F.max_by("_least", F.struct("_votes", -F.col("_least"))).alias("b")).select(F.col("id").alias("a"), "b")
    involved = written(looks.select("id").unionByName(members.select(F.col("member").alias("id"))).unionByName(sizes.where("short = 1").select("id")).distinct(), "involved")
    sets = written(set_rows(keep_listed(texts, "id", involved)), "sets")

    def apart(pairs: DataFrame, known: DataFrame | None) -> DataFrame:
        pairs = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct()
        if known is None:
            return pairs
        for x in ("a", "b"):
            pairs = pairs.join(known.select(F.col("id").alias(x), F.col("component").alias(f"_c{x}")), x, "left")
        return pairs.where("coalesce(_ca, a) != coalesce(_cb, b)").select("a", "b")

    links = cut(verified(apart(first, None), sets))
    reach = cut(components(links))
    release(docs.sparkSession)

    # signatures whose documents are not all in one component: every pair across components is checked
    label = lambda rows, x: rows.join(reach.select(F.col("id").alias(x), F.col("component").alias("_c")), x, "left").withColumn("_c", F.coalesce("_c", x))
    inside = label(members, "member").groupBy("key", "_c").agg(F.count(F.lit(1)).alias("_n")).groupBy("key").agg(F.min("_c").alias("_c0"), F.max("_c").alias("_c1"))
    open_looks = label(looks, "id").join(inside, "key").where("_c0 != _c1 or _c != _c0").select("key", "id", F.lit(True).alias("looks"), F.col("_c").alias("component"))
    open_targets = label(members, "member").join(open_looks.select("key").distinct(), "key", "left_semi")
    both = open_looks.unionByName(open_targets.select("key", F.col("member").alias("id"), F.lit(False).alias("looks"), F.col("_c").alias("component")))
    across = possible_pairs(both, sets)
    if not sizes.where("short = 1").isEmpty():
        level = F.floor(F.log2("n_shingles")).cast("int")
        few = sizes.where("short = 1").select(F.col("id").alias("a"), F.col("n_shingles").alias("_na"), F.explode(F.array(level - 1, level, level + 1)).alias("_level"))
        all_ids = sizes.where("n_shingles > 0").select(F.col("id").alias("b"), F.col("n_shingles").alias("_nb"), level.alias("_level"))
        near = (F.col("_nb") * 100 >= F.col("_na") * THRESHOLD) & (F.col("_na") * 100 >= F.col("_nb") * THRESHOLD)
        more = few.join(all_ids, "_level").where(near).select("a", "b")
        sets = set_rows(texts)
        across = across.unionByName(more)
    links = cut(links.unionByName(verified(apart(across, reach), sets)))
    reach = components(links)

    per_rep = sizes.join(reach, "id", "left").select(F.col("id").alias("rep"), "n_shingles", F.coalesce("component", "id").alias("_c"))
    # a document with several texts joins what each of them reaches
    by_class = classes.join(per_rep, "rep").select("id", "rep", "n_shingles", "_c")
    several = classes.groupBy("id").agg(F.count(F.lit(1)).alias("_m")).where("_m > 1")
    if not several.isEmpty():
        bridges = by_class.join(several, "id").where("n_shingles > 0").select(F.col("id").alias("a"), F.col("rep").alias("b"))
        wider = components(links.unionByName(bridges).unionByName(by_class.where("n_shingles > 0 and id != rep").select(F.col("id").alias("a"), F.col("rep").alias("b"))))
        by_class = by_class.drop("_c").join(wider, "id", "left").withColumn("_c", F.coalesce("component", "id"))
    per_doc = by_class.groupBy("id").agg(F.max("n_shingles").alias("n_shingles"), F.min("_c").alias("_c"))
    out = docs.select(F.col(key).alias("doc_id")).join(per_doc, F.col("doc_id") == F.col("id"), "left")
    return out.select("doc_id", "n_shingles", F.when(F.col("n_shingles") == 0, F.col("id")).otherwise(F.col("_c")).alias("component_id"))


def op10_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similarity_join(load(spark, sf_dir, "documents").select("doc_id", "text"))


OP10_SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w
  FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[i+1:i+5], ' ') END AS g
      FROM (SELECT doc_id, w, unnest(range(0, greatest(len(w) - 4, 1))) AS i FROM w WHERE len(w) > 0) AS x),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM s AS a JOIN s AS b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT p.a, p.b FROM p JOIN n AS x ON p.a = x.doc_id JOIN n AS y ON p.b = y.doc_id WHERE 100 * p.i >= 75 * (x.n + y.n - p.i)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, m.c AS component_id
FROM documents AS d LEFT JOIN n ON d.doc_id = n.doc_id JOIN (SELECT a, min(b) AS c FROM r GROUP BY a) AS m ON d.doc_id = m.a
"""


def near_copy_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each group of linked documents the one with the smallest id stays.

    Rows that share the smallest id all stay; rows with null ids and texts without words link with nothing and stay; an empty
    table stays empty; all columns pass through.
    """
    release(spark)
    found = similarity_join(docs.select("doc_id", "text"))
    gone = cut(found.where("component_id != doc_id").select(F.col("doc_id").alias("id")).distinct())
    return keep_listed(docs, "doc_id", gone, listed=False).select(*docs.columns)
