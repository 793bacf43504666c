"""Near duplicates by SimHash with deletion-variant signatures.

A fingerprint of 64 bits is cut into three segments. Of four or fewer differing bits at most one falls into some segment,
so two linked fingerprints have a segment that is equal once one bit of it is left out. Every fingerprint is listed under
its 64 one-wildcard variants (21 + 21 + 22); an equality join on the variant finds the pairs, and the join itself keeps
only those within the distance, each under the first variant that it shares, so that every pair comes out once.

Copies share a fingerprint and are one class before anything is paired, so the join sees different fingerprints alone.

Where many different fingerprints share a segment (a huge family of near copies, or a corpus so large that segments
recur by chance) pairs would grow with the square. Values of a segment that more than CROWD fingerprints have are counted
first, and the variants they fall under are not paired. Their fingerprints are listed under all points at half the
distance instead: two fingerprints are linked exactly if they share such a point, so linking each point's members to the
least of them gives the same components, in work that grows with the number of fingerprints alone.

Defined results: null or wordless text has fingerprint zero, linked like any other; repeated rows are repeated in the
result; rows without a key get no say in a component's name unless no other row has one; other columns are not read.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ASCII_LOWER, arrow, cut
from .graph import components

SHINGLE = 4
DISTANCE = 4
SEED = 42
SEGMENTS = ((0, 21), (21, 21), (42, 22))  # lowest bit, length
CROWD = 2_000  # fingerprints with one segment in common, above which the segment's variants are not paired
SALT = 32
_PART = 20_000


def fingerprint_of(text: str | None, shingle: int = SHINGLE) -> int:
    words = (text or "").encode("utf-8", "surrogatepass").translate(ASCII_LOWER).split()
    # bytes.split() cuts at the six ASCII spaces of the contract: 09-0D and 20
    if not words:
        return 0
    joined = b" ".join(words)
    ends, at = [], -1
    for w in words:
        at += len(w) + 1
        ends.append(at)
    starts = [0, *(e + 1 for e in ends)]
    n = max(1, len(words) - shingle + 1)
    last = ends[shingle - 1 :] if len(words) >= shingle else [len(joined)]
    counts, digest = np.zeros(64, dtype=np.int64), xxhash.xxh64_digest
    for p in range(0, n, _PART):
        h = b"".join([digest(joined[s:e], SEED) for s, e in zip(starts[p : min(n, p + _PART)], last[p : p + _PART], strict=False)])
        counts += np.unpackbits(np.frombuffer(h, dtype=np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > n).tobytes(), "big")


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """key and fp (the 64 bits as a signed long)."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches):
        for batch in batches:
            fp = np.array([fingerprint_of(t.as_py(), shingle) for t in batch.column(1)], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp.view(np.int64))], names=[key, "fp"])

    return arrow(docs.select(key, text), run, f"`{key}` {kind}, fp long")


def _variants(fp: str) -> str:
    """SQL: array of struct(variant number, the segment without one bit)."""
    parts, number = [], 0
    for low, size in SEGMENTS:
        segment = f"(shiftrightunsigned({fp}, {low}) & {(1 << size) - 1}L)"
        parts.append(f"transform(sequence(0, {size - 1}), j -> struct(cast({number} + j as int) as variant, {segment} & ~shiftleft(1L, j) as rest))")
        number += size
    return f"concat({', '.join(parts)})"


def _first_shared(x: str) -> str:
    """SQL: the first variant that two fingerprints with xor x share; what makes a pair come out once."""
    arms, number = [], 0
    for low, size in SEGMENTS:
        d = f"(shiftrightunsigned({x}, {low}) & {(1 << size) - 1}L)"
        arms.append(f"when {d} = 0 then {number} when bit_count({d}) = 1 then {number} + bit_count({d} - 1)")
        number += size
    return f"case {' '.join(arms)} end"


def _crowded(classes: DataFrame, fp: str, crowd: int) -> DataFrame:
    """variant, rest of every value of a segment that more than `crowd` fingerprints have.

    Segments have 2^21 + 2^21 + 2^22 values at most, so what is counted is summed before the shuffle at any size.
    """
    parts = ", ".join(f"struct({i} as part, shiftrightunsigned(`{fp}`, {low}) & {(1 << size) - 1}L as value)" for i, (low, size) in enumerate(SEGMENTS))
    counted = classes.select(F.expr(f"explode(array({parts}))").alias("s")).groupBy("s.part", "s.value").count().where(F.col("count") > crowd)
    arms, number = [], 0
    for i, (_, size) in enumerate(SEGMENTS):
        arms.append(f"when {i} then transform(sequence(0, {size - 1}), j -> struct(cast({number} + j as int) as variant, value & ~shiftleft(1L, j) as rest))")
        number += size
    return counted.select(F.expr(f"explode(case part {' '.join(arms)} end)").alias("v")).select("v.variant", "v.rest").distinct()


def _by_midpoints(prints: DataFrame, distance: int) -> DataFrame:
    """a < b: links enough to connect all of `prints` (f) that links within the distance connect.

    A link has a point at half its length (rounded down) from one end and the remainder from the other. Each point's
    members are linked to the least of those within the smaller radius. A point has no more members than its ball has
    points (2,081 for distance 4), so no window grows with the data.
    """
    inner, outer = distance // 2, distance - distance // 2
    ball = [sum(1 << i for i in bits) for n in range(outer + 1) for bits in combinations(range(64), n)]
    masks = F.lit(np.array(ball, dtype=np.uint64).view(np.int64))
    near = prints.select("f", F.explode(masks).alias("mask")).select("f", F.col("f").bitwiseXOR(F.col("mask")).alias("point"), (F.bit_count("mask") <= inner).alias("inside"))
    least = near.withColumn("least", F.min(F.when(F.col("inside"), F.col("f"))).over(Window.partitionBy("point")))
    return least.where(F.col("least") != F.col("f")).select(F.least("least", "f").alias("a"), F.greatest("least", "f").alias("b")).distinct()


def links(classes: DataFrame, fp: str = "fp", distance: int = DISTANCE, crowd: int | None = CROWD) -> DataFrame:
    """a < b: pairs of different fingerprints that differ in at most `distance` bits.

    All such pairs with crowd=None. Otherwise fingerprints under crowded variants come with as many links as connect them.
    """
    most = 2 * len(SEGMENTS) - 1
    if distance > most:
        raise ValueError(f"with {len(SEGMENTS)} segments the distance can be {most} at most")
    listed = classes.select(F.col(fp).alias("f")).select("f", F.explode(F.expr(_variants("f"))).alias("v")).select("f", "v.variant", "v.rest")
    through = None
    if crowd is not None:
        crowded = cut(_crowded(classes, fp, crowd))
        if not crowded.isEmpty():
            through = _by_midpoints(listed.join(crowded, ["variant", "rest"], "left_semi").select("f").distinct(), distance)
            listed = listed.join(crowded, ["variant", "rest"], "left_anti")
    a, b = listed.withColumnRenamed("f", "a"), listed.withColumnRenamed("f", "b")
    near = F.expr(f"a < b and bit_count(a ^ b) <= {distance} and variant = {_first_shared('(a ^ b)')}")
    pairs = a.join(b, ["variant", "rest"]).where(near).select("a", "b")
    return pairs if through is None else pairs.unionByName(through)


def groups(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = SHINGLE, distance: int = DISTANCE, crowd: int = CROWD) -> DataFrame:
    """key, fp, component_id (the smallest key reachable over links, itself included)."""
    prints = cut(fingerprints(docs, key, text, shingle))
    classes = cut(prints.groupBy("fp").agg(F.min(key).alias("least")))
    parts = components(links(classes, "fp", distance, crowd))
    named = classes.join(parts, classes.fp == parts.node, "left").select("fp", "least", "component")
    linked = named.where("component is not null")
    # a component may hold much of the corpus, so its members meet its least key under SALT keys
    least = linked.groupBy("component").agg(F.min("least").alias("component_id")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    joined = linked.withColumn("salt", F.pmod(F.xxhash64("fp"), F.lit(SALT)).cast("int")).join(least, ["component", "salt"]).select("fp", "component_id")
    by_print = cut(named.where("component is null").select("fp", F.col("least").alias("component_id")).unionByName(joined))
    return prints.join(by_print, "fp").select(key, "fp", "component_id")


def digest(grouped: DataFrame, key: str = "doc_id") -> DataFrame:
    return grouped.select(key, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, grouped: DataFrame, key: str = "doc_id") -> DataFrame:
    """The rows of docs that name their component; of repeated rows with that key one stays. Rows without a key stay."""
    kept = grouped.where(F.col(key) == F.col("component_id")).groupBy(key).count()
    named = docs.join(kept.select(key), key, "left_semi")
    if not kept.where("count > 1").isEmpty():
        named = named.dropDuplicates([key])
    return named.select(docs.columns).unionByName(docs.where(F.col(key).isNull()))
