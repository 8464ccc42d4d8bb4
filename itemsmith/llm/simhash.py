"""SimHash near-duplicates by the general pigeonhole principle.

Fingerprints are 64-bit majorities over hashed word shingles. Two stages follow
on the distinct fingerprints only. Bits are grouped into correlated parts, and a
dynamic programme gives each part its own threshold, by the candidate counts
estimated from all fingerprints: thresholds t_i with sum(t_i + 1) = radius + 1,
where -1 leaves a part out. A pair within the radius then agrees within t_i on
some part i. A threshold of t is probed under masks that drop t bits of the
part, so fingerprints that share a masked value are candidates, and a popcount
verifies them. A bucket that is too large for one pass is split by further masks
over the bits that its members may still differ in, which loses no pair, so that
there is no cap. Only a spanning forest of each bucket's links leaves it.

Edge cases: a null or wordless text has fingerprint zero and is linked like any
other; fewer words than a shingle count as one shingle; repeated rows and ties
share a fingerprint; rows without a key are linked too, but null is no component's
id unless no row of the component has a key; other columns, whatever their names,
are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded, cut, digest, join_skewed, pieces
from .components import connected_components

BITS = 64
#: Fingerprints of one bucket that are compared with each other in memory.
BUCKET = 1024
#: Cost of making one probe key against comparing one candidate pair.
KEY_COST = 20.0


def shingle_hashes(text: str | None, width: int, seed: int) -> np.ndarray:
    """XXH64 of each shingle of lower-cased (A-Z) words, repeats included."""
    words = text.encode().lower().split() if text else []
    if not words:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if len(words) < width:
        return np.array([digest(b" ".join(words), seed)], np.uint64)
    joined = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
    return np.fromiter((digest(s, seed) for s in joined), np.uint64, len(words) - width + 1)


def majority(hashes: np.ndarray, step: int = 1 << 16) -> int:
    """The 64-bit majority; a bit is set if more than half of the hashes have it."""
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), step):
        part = np.ascontiguousarray(hashes[at : at + step])
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 3, seed: int = 42) -> DataFrame:
    """(key, fp bigint) for every row."""
    rows = docs.select(docs[key].alias("key"), docs[text].cast("string").alias("text"))

    def run(batches):
        for batch in batches:
            for part, texts in pieces(batch, 1):  # some rows at a time, by their size
                made = np.array([majority(shingle_hashes(t, width, seed)) for t in texts], np.uint64)
                yield pa.RecordBatch.from_arrays([part.column("key"), pa.array(made.view(np.int64))], ["key", "fp"])

    return rows.mapInArrow(run, f"key {docs.schema[key].dataType.simpleString()}, fp bigint")


def bit_statistics(prints: DataFrame) -> tuple[int, np.ndarray]:
    """Count of fingerprints and the 64 x 64 table of bits that are set together, over all of them."""

    def run(batches):
        total, seen = np.zeros((BITS, BITS), np.int64), 0
        for batch in batches:
            bits = np.unpackbits(batch.column("fp").to_numpy().view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
            total, seen = total + (bits.T @ bits).astype(np.int64), seen + len(bits)
        if seen:
            yield pa.RecordBatch.from_pydict({"at": np.arange(BITS * BITS + 1), "n": np.append(total.ravel(), seen)})

    rows = prints.select("fp").mapInArrow(run, "at bigint, n bigint").groupBy("at").sum("n").collect()
    flat = np.zeros(BITS * BITS + 1, np.int64)
    for at, n in rows:
        flat[at] = n
    return int(flat[-1]), flat[:-1].reshape(BITS, BITS)


def group_bits(together: np.ndarray, n: int, bits: list[int], parts: int) -> list[list[int]]:
    """``bits`` in ``parts`` groups of even size; each starts at the bit with the least entropy left and takes those most correlated with it."""
    p = np.diag(together) / max(n, 1)
    spread = np.sqrt(np.maximum(p * (1 - p), 1e-9))
    tied = np.abs(together / max(n, 1) - np.outer(p, p)) / np.outer(spread, spread)
    left, groups = sorted(bits, key=lambda b: (spread[b], b)), []
    for i in range(parts):
        group = [left.pop(0)]
        for _ in range(len(left) // (parts - i) if i < parts - 1 else len(left)):
            if i < parts - 1 and len(group) >= math.ceil(len(bits) / parts):
                break
            best = max(left, key=lambda b: (sum(tied[b, g] for g in group), -b))
            left.remove(best)
            group.append(best)
        groups.append(sorted(group))
    return groups


def mask_of(bits) -> int:
    return sum(1 << b for b in bits)


def signed(mask: int) -> int:
    return mask - (1 << BITS) if mask >> (BITS - 1) else mask


def masks_for(group: list[int], threshold: int) -> list[int]:
    """Masks under which two values that differ in at most ``threshold`` bits of the group agree somewhere."""
    from itertools import combinations

    return [mask_of(set(group) - set(dropped)) for dropped in combinations(group, min(threshold, len(group)))] if threshold >= 0 else []


def allocate(costs: list[list[float]], radius: int) -> tuple[float, list[int]]:
    """Thresholds with sum(t + 1) = radius + 1 at the least total cost. costs[i][t + 1] is that of part i at t; at -1 it is free."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for part in costs:
        step: dict[int, tuple[float, list[int]]] = {}
        for spent, (cost, chosen) in best.items():
            for t in range(-1, radius - spent + 1):
                got = (cost + part[t + 1], [*chosen, t])
                if spent + t + 1 not in step or got < step[spent + t + 1]:
                    step[spent + t + 1] = got
        best = step
    return best[radius + 1]


def plan_masks(prints: DataFrame, n: int, together: np.ndarray, radius: int, part_counts: tuple[int, ...]) -> list[int]:
    """Probe masks of the cheapest partitioning and allocation."""
    layouts = {m: group_bits(together, n, list(range(BITS)), m) for m in part_counts}
    named = [(m, i, mask_of(g)) for m, groups in layouts.items() for i, g in enumerate(groups)]
    held = F.explode(F.array(*[F.struct(F.lit(k).alias("part"), F.col("fp").bitwiseAND(F.lit(signed(x))).alias("v")) for k, (_, _, x) in enumerate(named)])).alias("s")
    # Pairs that agree on the whole part, counted over all fingerprints.
    pairs = prints.select(held).groupBy("s.part", "s.v").count().groupBy("part").agg(F.sum(F.col("count").cast("double") * (F.col("count") - 1) / 2)).collect()
    agree = {named[k][:2]: c for k, c in pairs}
    p = np.diag(together) / max(n, 1)
    differ = np.clip(2 * p * (1 - p), 1e-6, 1 - 1e-6)
    found = []
    for m, groups in layouts.items():
        costs = []
        for i, g in enumerate(groups):
            odds = differ[g] / (1 - differ[g])
            e1, e2 = odds.sum(), (odds.sum() ** 2 - (odds**2).sum()) / 2
            within = [1.0, 1 + e1, 1 + e1 + e2]  # candidates within t bits, over those at no difference
            costs.append([0.0, *[KEY_COST * n * math.comb(len(g), t) + (agree.get((m, i), 0) + 1) * within[t] for t in range(radius + 1)]])
        cost, chosen = allocate(costs, radius)
        found.append((cost, m, [x for g, t in zip(groups, chosen, strict=True) for x in masks_for(g, t)]))
    return min(found)[2]


def forest(batches, radius: int):
    """Links of rows sorted by (mask, value): a star for each component within a bucket."""
    held: list[pa.RecordBatch] = []

    def links(table: pa.Table):
        mask, value, fp = (table.column(c).to_numpy() for c in ("mask", "value", "fp"))
        first = np.flatnonzero(np.append(True, (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])))
        end = np.repeat(np.append(first[1:], len(fp)), np.diff(np.append(first, len(fp))))
        bits, label, rows, step = fp.view(np.uint64), np.arange(len(fp)), np.arange(len(fp)), 1
        lefts, rights = [], []
        while len(rows := rows[rows + step < end[rows]]):
            near = rows[np.bitwise_count(bits[rows] ^ bits[rows + step]) <= radius]
            lefts.append(near)
            rights.append(near + step)
            step += 1
        a, b = (np.concatenate(x) if x else np.empty(0, int) for x in (lefts, rights))
        while len(a) and (label[a] != label[b]).any():
            low = np.minimum(label[a], label[b])
            np.minimum.at(label, a, low)
            np.minimum.at(label, b, low)
            label = label[label]
        moved = np.flatnonzero(label != np.arange(len(fp)))
        return pa.RecordBatch.from_arrays([pa.array(fp[moved]), pa.array(fp[label[moved]])], ["a", "b"])

    for batch in batches:
        if not len(batch):
            continue
        table = pa.Table.from_batches([*held, batch])
        mask, value = table.column("mask").to_numpy(), table.column("value").to_numpy()
        last = int(np.flatnonzero(np.append(True, (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])))[-1])
        if last:
            yield links(table.slice(0, last))
        held = table.slice(last).combine_chunks().to_batches()
    if held:
        yield links(pa.Table.from_batches(held))


def near_links(prints: DataFrame, radius: int = 2, bucket: int = BUCKET, part_counts: tuple[int, ...] = (2, 3, 4)) -> DataFrame:
    """(a, b) links that connect all distinct ``fp`` within the radius as the full set of links would."""
    spark = prints.sparkSession
    n, together = bit_statistics(prints)
    masks = plan_masks(prints, n, together, radius, part_counts)
    found = spark.createDataFrame([], "a bigint, b bigint")
    rows = prints.select("fp", F.explode(F.array(*[F.lit(signed(x)) for x in masks])).alias("mask"))
    # With no more open bits than the radius a bucket has 2^radius members at most.
    fits = (F.col("size") <= bucket) | (F.bit_count("mask") >= BITS - radius)
    while True:
        rows = rows.select("fp", "mask", F.col("fp").bitwiseAND(F.col("mask")).alias("value"))
        sizes = cut(rows.groupBy("mask", "value").agg(F.count("*").alias("size")).where("size > 1"))
        fit = rows.join(sizes.where(fits), ["mask", "value"]).select("mask", "value", "fp")
        fit = fit.repartition("mask", "value").sortWithinPartitions("mask", "value", "fp")
        found = cut(found.unionByName(fit.mapInArrow(lambda it: forest(it, radius), "a bigint, b bigint")).distinct())
        large = [r[0] for r in sizes.where(~fits).select("mask").distinct().collect()]  # masks, not rows
        if not large:
            return found
        child = []
        for x in large:
            open_bits = [b for b in range(BITS) if not x >> b & 1]
            child += [(x, signed((x % (1 << BITS)) | mask_of(g))) for g in group_bits(together, n, open_bits, radius + 1)]
        children = F.broadcast(spark.createDataFrame(child, "mask bigint, child bigint"))
        rows = rows.join(sizes.where(~fits), ["mask", "value"]).join(children, "mask").select("fp", F.col("child").alias("mask"))


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", radius: int = 2, width: int = 3, seed: int = 42) -> DataFrame:
    """(key, fp, component_id) for every row; component_id is the smallest key reachable over links."""
    made = cut(fingerprints(docs, key, text, width, seed))
    prints = cut(made.groupBy("fp").agg(F.min("key").alias("rep"), F.count("*").alias("n")))
    labels = connected_components(near_links(prints.select("fp"), radius))
    joined = prints.join(labels.withColumnRenamed("node", "fp"), "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    named = cut(joined.select("fp", "component", "rep", "n"))
    least = named.groupBy("component").agg(F.min("rep").alias("component_id"), F.sum("n").alias("whole"))
    # A component of many fingerprints may be as hot as one fingerprint.
    total = made.count()
    classes = cut(join_skewed(named, least, "component", "whole", total).select("fp", "component_id", "n"))
    return join_skewed(made, classes, "fp", "n", total).select(F.col("key").alias(key), "fp", "component_id")


def deduplicate(docs: DataFrame, key: str = "doc_id", text: str = "text", radius: int = 2, width: int = 3) -> DataFrame:
    """One row of each group of near duplicates; see ``keep_first``."""
    named = docs.select(F.struct(digest(key, text).alias("rid"), docs[key].alias("key")).alias("row"), docs[text].alias("text"))
    made = cut(fingerprints(named, "row", "text", width).select("key.rid", "key.key", "fp"))
    prints = cut(made.groupBy("fp").agg(first_row().alias("first")))
    labels = connected_components(near_links(prints.select("fp"), radius)).withColumnRenamed("node", "fp")
    firsts = prints.join(labels, "fp", "left").select(F.coalesce("component", "fp").alias("component"), "first")
    return keep_first(docs, made, firsts, key, text)


def first_row():
    """Of rows (rid, key) the one that stays: the smallest key, null last, then the smallest rid."""
    return F.min(F.struct(F.col("key").isNull().alias("none"), "key", "rid"))


def keep_first(docs: DataFrame, made: DataFrame, firsts: DataFrame, key: str, text: str) -> DataFrame:
    """One row of ``docs`` for each component: the one with the smallest key, null last; among equal keys by the digest of key and text.

    ``made`` has the ``rid`` (digest of key and text) of every row and ``firsts`` are (component, first), any number for each component. Rows are told
    apart by key and text, so that rows that share a key have fates of their own; of rows with the same key and text one stays, the first by its other columns.
    """
    best = firsts.groupBy("component").agg(F.min("first").alias("first")).select("first.rid", F.lit(True).alias("stays"))
    fate = cut(made.groupBy("rid").agg(F.count("*").alias("n")).join(best, "rid", "left").where("n > 1 or stays is null").select(F.col("rid").alias("_row_digest"), "stays"))
    named, count = docs.withColumn("_row_digest", digest(key, text)), fate.count()
    kept = named.join(bounded(fate.select("_row_digest"), count, 96), "_row_digest", "left_anti").select(*docs.columns)
    again = fate.where("stays").select("_row_digest")
    if not again.head(1):
        return kept
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    ordered = not any(t in f.dataType.simpleString() for f in docs.schema.fields for t in ("map<", "variant"))
    doubled = named.join(bounded(again, count, 96), "_row_digest", "left_semi").groupBy("_row_digest").agg((F.min if ordered else F.any_value)(whole).alias("_row"))
    return kept.unionByName(doubled.select("_row.*"))
