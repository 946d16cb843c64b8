"""Order-sensitive fingerprints of whole texts (operator 4), in DataFrame functions only.

A text becomes a row of tokens (runs of up to 16 non-space characters; ideographs stand alone), its k-mers are
runs of ``K`` tokens, and the j-th occurrence of a k-mer is numbered j. The pair (k-mer, j) is hashed; the hash
deals it to one of ``BINS`` bins. Of each bin the ``KEPT`` smallest are taken, put back into text order, and
their tuple is hashed. Texts agree in a bin when they chose the same k-mers *in the same order*, so the share of
agreeing bins falls with edit distance, also for mere moves that leave the set of k-mers alone.

A short text would leave bins with one k-mer or none, which carry no order. So its pairs are dealt again in
further rounds, by other hashes, until there are about ``FULL`` elements; in a bin every element of a round comes
before those of later rounds, so rounds only fill what is open, and a long text, whose first round fills all
bins, is not changed by them.

Everything is a sort or a linear pass over one array, so the work is n log n in the text; no row is exploded.

Defined results: a null text counts as empty; a text without tokens has the empty fingerprint; two empty
fingerprints have likeness 1, an empty and another one 0; a text shorter than K tokens is one k-mer; equal
texts have equal fingerprints, so repeated rows do; rows with null id come first in the order of ids, and rows
that share an id follow each other by text; other columns, clashing names included, are not carried; an empty
table gives an empty table. Positions are exact up to 2^29 tokens, more than a row's array can hold.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coaccess.llm.common import load

K, BINS, KEPT, FULL = 2, 64, 2, 256
#: Bits: a k-mer's hash; an element is its bin, then round and hash, then its position, 63 in all. Texts of
#: LONG_FROM tokens or more have one round and give the bits of the round to the position.
KMER, BIN, ROUND, REST, SHORT, LONG, TUPLE = 34, 6, 6, 28, 23, 29, 26
LONG_FROM, AT = 1 << SHORT, 63 - BIN
TOKEN = r"\p{IsHan}|[^\s\p{IsHan}]{1,16}"


def low(bits: int) -> int:
    return (1 << bits) - 1


def fingerprint(df: DataFrame, text: str, out: str) -> DataFrame:
    """``df`` with the signature of ``text`` as ``out array<bigint>``: one entry (bin, tuple hash) for each bin in use."""
    t, s, e, p, r, q = (f"_{out}_{x}" for x in ("tokens", "sorted", "starts", "width", "ranked", "chosen"))
    df = df.withColumn(t, F.regexp_extract_all(F.coalesce(F.col(text), F.lit("")), F.lit(TOKEN), F.lit(0)))
    df = df.withColumn(p, F.expr(f"case when size({t}) >= {LONG_FROM} then {LONG} else {SHORT} end"))  # bits of a position
    kmer = "xxhash64(" + ", ".join(["x"] + [f"{t}[i + {j}]" for j in range(1, K)]) + ")"
    df = df.withColumn(
        s,
        F.expr(
            f"""sort_array(case when size({t}) = 0 then cast(array() as array<bigint>)
            when size({t}) < {K} then array(shiftleft(xxhash64(array_join({t}, ' ')) & {low(KMER)}L, {p}))
            else transform(slice({t}, 1, size({t}) - {K - 1}), (x, i) -> shiftleft({kmer} & {low(KMER)}L, {p}) | cast(i as bigint)) end)"""
        ),
    )
    # runs of one k-mer in the sorted array give the occurrence numbers 1, 2, ...
    df = df.withColumn(
        e,
        F.expr(
            f"""case when size({s}) = 0 then cast(array() as array<int>)
            else filter(sequence(0, size({s}) - 1), i -> i = 0 or shiftright({s}[i], {p}) != shiftright({s}[greatest(i - 1, 0)], {p})) end"""
        ),
    )
    numbers = f"flatten(transform(zip_with({e}, concat(slice({e}, 2, size({e})), array(size({s}))), (a, b) -> b - a), c -> sequence(1, greatest(c, 1))))"
    place = f"x & (shiftleft(1L, {p}) - 1L)"

    def element(number: str) -> str:
        h = f"xxhash64(shiftright(x, {p}), o{number})"
        rest = f"{h} & {low(REST)}L" + (f" | shiftleft(cast(n as bigint), {REST})" if number else "")
        return f"shiftleft(shiftright({h}, {REST}) & {low(BIN)}L, {AT}) | shiftleft({rest}, {p}) | ({place})"

    once = f"zip_with({s}, {numbers}, (x, o) -> {element('')})"
    # enough rounds for FULL elements: a power of two, so that texts of like lengths have the same
    again = f"cast(least({1 << ROUND}, power(2, ceil(log2({FULL} / size({s}))))) as int)"
    rounds = f"flatten(transform(sequence(1, {again} - 1), n -> zip_with({s}, {numbers}, (x, o) -> {element(', n')})))"
    df = df.withColumn(
        r, F.expr(f"case when size({s}) = 0 then {s} when size({s}) >= {FULL} then sort_array({once}) else sort_array(concat({once}, {rounds})) end")
    )
    smallest = f"filter({r}, (x, i) -> i < {KEPT} or shiftright(x, {AT}) != shiftright({r}[greatest(i - {KEPT}, 0)], {AT}))"
    # bin, then position, then what was chosen
    in_order = f"shiftleft(shiftright(x, {AT}), {AT}) | shiftleft({place}, {AT} - {p}) | (shiftright(x, {p}) & (shiftleft(1L, {AT} - {p}) - 1L))"
    df = df.withColumn(q, F.expr(f"sort_array(transform({smallest}, x -> {in_order}))"))
    members = f"transform(filter(slice({q}, i + 1, {KEPT}), y -> shiftright(y, {AT}) = shiftright(x, {AT})), y -> y & (shiftleft(1L, {AT} - {p}) - 1L))"
    entry = f"shiftleft(shiftright(x, {AT}), {TUPLE}) | (xxhash64({members}) & {low(TUPLE)}L)"
    first = f"i = 0 or shiftright(x, {AT}) != shiftright({q}[greatest(i - 1, 0)], {AT})"
    df = df.withColumn(out, F.expr(f"filter(transform({q}, (x, i) -> case when {first} then {entry} end), v -> v is not null)"))
    return df.drop(t, s, e, p, r, q)


def as_text(signature: str) -> Column:
    return F.expr(f"array_join(transform({signature}, v -> lpad(hex(v), 8, '0')), '')")


def likeness(a: str, b: str) -> Column:
    """Share of the bins used by either text in which both chose the same k-mers in the same order."""
    bins = f"size(array_union(transform({a}, v -> shiftright(v, {TUPLE})), transform({b}, v -> shiftright(v, {TUPLE}))))"
    return F.expr(f"case when {bins} = 0 then 1.0D else cast(size(array_intersect({a}, {b})) as double) / {bins} end")


def bucket_of(key: Column, bounds: list[int]) -> Column:
    """Number of ``bounds`` that ``key`` reaches, found in two short looks rather than one long one."""
    if not bounds:
        return F.lit(0)
    step = max(1, math.isqrt(len(bounds)))
    coarse = F.array(*[F.lit(b) for b in bounds[step - 1 :: step]])
    fine = F.array(*[F.lit(b) for b in bounds])
    groups = F.size(F.filter(coarse, lambda b: b <= key))
    return groups * step + F.size(F.filter(F.slice(fine, groups * step + 1, F.lit(step)), lambda b: b <= key))


def with_next(docs: DataFrame, key: str = "doc_id", text: str = "text") -> tuple[DataFrame, Window]:
    """Rows dealt to key ranges, each range closed by a copy of the row that follows it (``_ghost``).

    Returns the rows and the window in which ``lead`` gives a row's successor; the last row's is the first.
    Driver state is one number for each range.
    """
    spark = docs.sparkSession
    rows = docs.withColumn("_key", F.coalesce(F.col(key), F.lit(-(1 << 63)))).withColumn(text, F.coalesce(F.col(text), F.lit("")))
    n = 2 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = rows.select("_key").agg(F.percentile_approx("_key", [i / n for i in range(1, n)], 20 * n)).first()[0] or []
    bucket = bucket_of(F.col("_key"), sorted(set(found)))
    rows = rows.withColumn("_bucket", bucket)
    least = sorted((r[0], r[1]) for r in rows.groupBy("_bucket").agg(F.min("_key")).collect())
    before = [(low_key, least[i - 1][0]) for i, (_, low_key) in enumerate(least)]
    ghosts = spark.createDataFrame(before, "_key long, _to int")
    copies = rows.join(F.broadcast(ghosts), "_key").withColumn("_bucket", F.col("_to")).withColumn("_ghost", F.lit(True))
    columns = [*docs.columns, "_key", "_bucket", "_ghost"]
    both = rows.withColumn("_ghost", F.lit(False)).select(*columns).unionByName(copies.select(*columns))
    return both, Window.partitionBy("_bucket").orderBy("_ghost", "_key", text)


def fingerprints_with_edits(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Fingerprint of each text, of its edited text, and likeness to that and to the next document."""
    rows, order = with_next(docs.select(F.col(key).alias("doc_id"), F.col(text).alias("text")))
    rows = rows.withColumn("_next", F.lead("text").over(order)).withColumn("n_chars", F.length("text").cast("long"))
    half = (F.col("n_chars") / 2).cast("long").cast("int")
    head = F.expr("substring(text, 1, cast(n_chars - n_chars div 2 as int))")
    rows = rows.withColumn("_edited", F.concat(head, F.substring(F.coalesce("_next", F.lit("")), F.lit(1), half)))
    rows = fingerprint(fingerprint(rows, "text", "_sig"), "_edited", "_edited_sig")
    rows = rows.withColumn("edited_sha256", F.sha2("_edited", 256)).drop("_next", "_edited")
    rows = rows.withColumn("_next_sig", F.lead("_sig").over(order)).where(~F.col("_ghost"))
    return rows.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        as_text("_sig").alias("fingerprint"),
        as_text("_edited_sig").alias("edited_fingerprint"),
        likeness("_sig", "_edited_sig").alias("near_edited"),
        likeness("_sig", "_next_sig").alias("near_next"),
    )


def op4_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints_with_edits(load(spark, sf_dir, "documents"))
