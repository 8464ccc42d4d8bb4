"""Benchmark decontamination: size-partitioned MinHash containment search, verified exactly.

Native: DataFrame functions only. Test items are partitioned by their number of
distinct word shingles into powers of two. For each partition the documents are
cut into blocks of a quarter of the partition's lower bound, so that a short item
covers whole blocks of a document however long that is. A block keeps two
MinHashes, the least of its shingle hashes in rising and in falling order; an
item keeps all of its hashes. A block's MinHash is one of the item's with the
share f of the block that the item contains, and an item contained to 0.8 is
missed only if both MinHashes of all blocks it touches fail: at most
(0.2^3 * 0.6^2)^2, under 1 in 100,000, and never if a whole block is contained.
Candidates are verified by the exact share of the item's distinct shingles that
occur in the document.

Blocks are made and probed where the document is read, so nothing that grows
with the documents is shuffled; only the texts of candidates are read again.

Edge cases: null and wordless texts match nothing; a text of fewer words than a
shingle counts as one shingle of all its words; items with the same words are
searched once and all reported; repeated rows are reported once for each key; an
empty table on either side gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded, cut

WIDTH = 5
#: Blocks that the smallest item of a partition covers.
BLOCKS = 4


def once(value, use):
    """``use(value)`` with the value computed once; a column used inside a lambda would be computed at each step."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def words(text):
    """Lower-cased runs of letters and digits."""
    return F.regexp_extract_all(F.lower(F.coalesce(text.cast("string"), F.lit(""))), F.lit(r"[\p{L}\p{N}]+"), F.lit(0))


def starts(tokens, width: int):
    return F.sequence(F.lit(1), F.greatest(F.size(tokens) - width + 1, F.lit(1)))


def shingles(tokens, width: int = WIDTH):
    """Distinct shingles as text."""
    made = once(tokens, lambda t: F.array_distinct(F.transform(starts(t, width), lambda i: F.array_join(F.slice(t, i, width), " "))))
    return F.when(F.size(tokens) == 0, F.array().cast("array<string>")).otherwise(made)


def shingle_hashes(tokens, width: int = WIDTH):
    """A 64-bit hash of each shingle, from the hashes of its words."""
    hashed = F.transform(tokens, lambda w: F.xxhash64(w))
    return once(hashed, lambda t: F.transform(starts(t, width), lambda i: F.xxhash64(F.slice(t, i, width))))


def block_minima(rows: DataFrame, lengths: list[tuple[int, int]], hashes: str = "hashes") -> DataFrame:
    """(other columns, part, h): both MinHashes of every block, for each (part, block length)."""
    others = [c for c in rows.columns if c != hashes]
    for_part = F.inline(F.array(*[F.struct(F.lit(p).alias("part"), F.lit(n).alias("len")) for p, n in lengths]))
    places = F.explode(F.sequence(F.lit(1), F.size(hashes), F.col("len"))).alias("at")
    block = rows.where(F.size(hashes) > 0).select(*others, hashes, for_part).select(*others, "part", "len", hashes, places)
    held = F.slice(hashes, F.col("at"), F.col("len"))
    return block.select(*others, "part", F.explode(F.array(F.array_min(held), F.array_max(held))).alias("h"))


def find_contained(docs: DataFrame, items: DataFrame, key: str = "doc_id", item: str = "item_id", text: str = "text", least: float = 0.8, width: int = WIDTH, blocks: int = BLOCKS) -> DataFrame:
    """(key, item, n_item, n_shared, containment) for each document and item with at least that containment."""
    known = items.select(items[item].alias("item"), words(items[text]).alias("tokens")).where(F.size("tokens") > 0)
    known = cut(known.withColumn("body", F.array_join("tokens", " ")))
    each = known.groupBy("body").agg(F.first("tokens").alias("tokens")).withColumn("rep", F.xxhash64("body"))
    each = each.withColumn("item_shingles", shingles(F.col("tokens"), width)).withColumn("part", F.floor(F.log2(F.size("item_shingles"))).cast("int"))
    each = cut(each)
    n_items, n_shingles = each.agg(F.count("*"), F.coalesce(F.sum(F.size("item_shingles")), F.lit(0))).first()
    parts = sorted(r[0] for r in each.select("part").distinct().collect())  # at most the logarithm of the longest item
    if not parts:
        return hits_of(docs.limit(0), items.limit(0), key, item)
    own = each.select("part", "rep", F.explode(shingle_hashes(F.col("tokens"), width)).alias("h")).distinct()

    # A collision of uid only adds a candidate, which verification settles.
    rows = docs.select(docs[key].alias("key"), docs[text].cast("string").alias("text"), F.xxhash64(docs[key], docs[text].cast("string")).alias("uid")).where("text is not null")
    tokens = rows.select("uid", words(F.col("text")).alias("tokens")).where(F.size("tokens") > 0)
    minima = block_minima(tokens.select("uid", shingle_hashes(F.col("tokens"), width).alias("hashes")), [(p, max(1, 2**p // blocks)) for p in parts])
    candidates = cut(minima.join(bounded(own, n_shingles, 32), ["part", "h"]).select("uid", "rep").distinct())

    asked = bounded(each.select("rep", "item_shingles"), n_shingles, 64)
    paired = rows.join(bounded(candidates, candidates.count(), 24), "uid").select("key", "text", "rep")
    checked = paired.withColumn("shingles", shingles(words(F.col("text")), width)).join(asked, "rep")
    n_item, shared = F.size("item_shingles").cast("long"), F.size(F.array_intersect("item_shingles", "shingles")).cast("long")
    hits = checked.select("key", "rep", n_item.alias("n_item"), shared.alias("n_shared")).where(F.col("n_shared") >= F.lit(least) * F.col("n_item"))
    hits = hits.groupBy("key", "rep", "n_item").agg(F.max("n_shared").alias("n_shared"))
    names = bounded(known.select("item", F.xxhash64("body").alias("rep")), n_items, 64)
    return hits.join(names, "rep").select(F.col("key").alias(key), F.col("item").alias(item), "n_item", "n_shared", (F.col("n_shared") / F.col("n_item")).alias("containment"))


def hits_of(docs: DataFrame, items: DataFrame, key: str, item: str) -> DataFrame:
    """The result's columns without rows."""
    none = docs.select(docs[key]).withColumn(item, F.lit(None).cast(items.schema[item].dataType))
    return none.withColumns({"n_item": F.lit(0).cast("long"), "n_shared": F.lit(0).cast("long"), "containment": F.lit(0.0)})
