"""Registered queries of the library, with SQL for another engine beside them."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import builders, measures, sqlapi
from .functions.session import cut, table
from .operators import candidates as C
from .operators import counting, derived, layout, relational
from .plans import baselines, metrics, miners
from .sources.transactions import DATABASE_SQL, DATABASES, order_facts
from .streaming import streams

Query = Callable[[SparkSession, str], DataFrame]

#: Least support for each database: the miners, and the slower baselines.
SUPPORT = {
    "customer_parts": "0.003", "customer_part_names": "0.10", "order_parts": "0.0001", "order_profile": "0.01",
    "order_brands": "0.001", "doc_words": "0.40", "embedding_signs": "0.20", "hour_users": "0.01",
}
BASELINE_SUPPORT = SUPPORT | {"customer_part_names": "0.20", "order_profile": "0.02", "order_brands": "0.005", "embedding_signs": "0.25", "hour_users": "0.02"}
#: Databases that SQL checks by rows of transactions; the others by bit strings.
SPARSE = ("customer_parts", "order_parts")


def mined_sql(db: str, support: str) -> str:
    """Common table expressions that end in ``res`` (k, itemset, support)."""
    head = f"""with recursive db as materialized ({DATABASE_SQL[db]}),
size as (select count(distinct tid) as n, cast(ceil(cast('{support}' as decimal(12, 6)) * count(distinct tid)) as bigint) as ms from db),
freq as materialized (select item, count(*) as support from db group by item having count(*) >= (select ms from size)),"""
    if db in SPARSE:
        return f"""{head}
held as materialized (select tid, item from db semi join freq using (item)),
lvl as (select 1 as k, item as last, item as itemset, tid from held
  union all select k, last, itemset, tid from (select r.k + 1 as k, h.item as last, r.itemset || '|' || h.item as itemset, r.tid, count(*) over (partition by r.itemset || '|' || h.item) as c
    from lvl r join held h on h.tid = r.tid and h.item > r.last) where c >= (select ms from size)),
res as (select k::int as k, itemset, count(*)::bigint as support from lvl group by k, itemset)"""
    return f"""{head}
ids as (select tid, (row_number() over (order by tid) - 1)::int as r from (select distinct tid from db)),
bits as materialized (select item, bitstring_agg(r, 0, 16383) as b from db semi join freq using (item) join ids using (tid) group by item),
lvl as (select 1 as k, item as last, item as itemset, b from bits
  union all select r.k + 1, x.item, r.itemset || '|' || x.item, r.b & x.b from lvl r join bits x on x.item > r.last where bit_count(r.b & x.b) >= (select ms from size)),
res as (select k::int as k, itemset, bit_count(b)::bigint as support from lvl)"""


def mining_sql(db: str, support: str, select: str = "select k, itemset, support from res") -> str:
    return f"{mined_sql(db, support)}\n{select}"


FOUND: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    FOUND[name] = query
    if sql:
        SQL[name] = sql


# Items, layouts and kernels.


def frequent_items(db: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    data = DATABASES[db](spark, sf_dir).persist()
    return layout.frequent_items(data, measures.support_count(SUPPORT[db], layout.transactions(data)))


for _db in DATABASES:
    add(f"frequent_items__{_db}", partial(frequent_items, _db), f"""with db as ({DATABASE_SQL[_db]}), f as (select item, count(*)::bigint as support from db group by item
having count(*) >= (select cast(ceil(cast('{SUPPORT[_db]}' as decimal(12, 6)) * count(distinct tid)) as bigint) from db)) select (row_number() over (order by item) - 1)::int as item_id, item, support from f""")


def horizontal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return layout.to_horizontal(DATABASES["order_brands"](spark, sf_dir)).select("tid", F.array_join("items", "|").alias("items"))


add("horizontal__order_brands", horizontal, f"select tid, string_agg(item, '|' order by item) as items from ({DATABASE_SQL['order_brands']}) group by tid")


def vertical(spark: SparkSession, sf_dir: str) -> DataFrame:
    return layout.to_vertical(DATABASES["order_brands"](spark, sf_dir)).select("item", F.size("tids").cast("long").alias("support"), F.array_min("tids").alias("first_tid"), F.array_max("tids").alias("last_tid"))


add("vertical__order_brands", vertical, f"select item, count(*)::bigint as support, min(tid) as first_tid, max(tid) as last_tid from ({DATABASE_SQL['order_brands']}) group by item")


def bitmap_row_ones(db: str, encoding: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    ready = miners.prepare(DATABASES[db](spark, sf_dir), SUPPORT[db])
    store = layout.build_bitmap(ready.pairs, ready.m, ready.n, encoding=encoding)
    return store.ones().join(ready.dictionary, "item_id").select("item", "ones")


for _db, _enc in (("order_brands", "dense"), ("customer_part_names", "dense"), ("order_parts", "auto"), ("hour_users", "sparse")):
    add(f"bitmap_row_ones__{_db}", partial(bitmap_row_ones, _db, _enc), mining_sql(_db, SUPPORT[_db], "select item, support::bigint as ones from freq"))


def builtin_bitmap_ones(spark: SparkSession, sf_dir: str) -> DataFrame:
    ready = miners.prepare(DATABASES["order_brands"](spark, sf_dir), SUPPORT["order_brands"])
    ones = layout.builtin_bitmaps(ready.pairs).groupBy("item_id").agg(F.sum(F.bitmap_count("bits")).alias("ones"))
    return ones.join(ready.dictionary, "item_id").select("item", "ones")


add("builtin_bitmap_ones__order_brands", builtin_bitmap_ones, SQL["bitmap_row_ones__order_brands"])


def bitmap_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transactions with both and with either of two brands."""
    ready = miners.prepare(DATABASES["order_brands"](spark, sf_dir), SUPPORT["order_brands"])
    two = cut(layout.builtin_bitmaps(ready.pairs.join(F.broadcast(ready.dictionary.where(F.col("item").isin("Brand#1", "Brand#10")).select("item_id")), "item_id")))
    both, either = relational.bitmap_intersection(two, 2), relational.bitmap_union(two)
    return both.agg(F.lit("both").alias("sets"), F.coalesce(F.sum("ones"), F.lit(0)).alias("ones")).unionByName(either.agg(F.lit("either").alias("sets"), F.coalesce(F.sum("ones"), F.lit(0)).alias("ones")))


add("bitmap_sets__order_brands", bitmap_sets, f"""with t as (select tid, count(*) as c from ({DATABASE_SQL['order_brands']}) where item in ('Brand#1', 'Brand#10') group by tid)
select 'both' as sets, count(*) filter (where c = 2)::bigint as ones from t union all select 'either', count(*)::bigint from t""")


def popcount_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 16-bit words of the order keys of all lines: ones by the table, and how often a word occurs."""
    return counting.ones_of_words(table(spark, sf_dir, "lineitem"), "l_orderkey")


add("popcount_table", popcount_table, "select w::int as value, bit_count(w)::int as ones, count(*)::bigint as words from (select unnest([l_orderkey & 65535, (l_orderkey >> 16) & 65535, (l_orderkey >> 32) & 65535, (l_orderkey >> 48) & 65535]) as w from lineitem) group by w")


def pair_supports(db: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return miners.named_pairs(miners.prepare(DATABASES[db](spark, sf_dir), SUPPORT[db]))


for _db in ("order_parts", "order_profile", "hour_users"):
    add(f"pair_supports__{_db}", partial(pair_supports, _db), f"""with db as ({DATABASE_SQL[_db]}), size as (select cast(ceil(cast('{SUPPORT[_db]}' as decimal(12, 6)) * count(distinct tid)) as bigint) as ms from db)
select a.item || '|' || b.item as itemset, count(*)::bigint as support from db a join db b on a.tid = b.tid and a.item < b.item group by 1 having count(*) >= (select ms from size)""")


def level_two(spark: SparkSession, sf_dir: str) -> tuple[miners.Prepared, DataFrame]:
    ready = miners.prepare(DATABASES["order_profile"](spark, sf_dir), SUPPORT["order_profile"])
    pairs = counting.pair_supports(ready.lists, ready.count).select(F.array("left", "right").alias("items"), "support")
    return ready, cut(pairs.withColumn("bits", C.item_bits(F.col("items"), ready.m)).withColumn("row_id", F.monotonically_increasing_id()))


def prefix_join(method: str, prune: str | None, spark: SparkSession, sf_dir: str) -> DataFrame:
    ready, level = level_two(spark, sf_dir)
    rows = {"equi": C.join_equi, "bitmap": C.join_bitmaps, "sorted_run": C.join_sorted_run}[method](level).select("items")
    if prune:
        rows = cut(rows.withColumn("cand_id", F.monotonically_increasing_id()))
    if prune == "semi_join":
        rows = C.prune_semi_join(rows, level)
    elif prune == "binary_search":
        import numpy as np

        known = np.array([r[0] for r in level.select("items").collect()], np.int32)
        rows = C.prune_binary_search(rows, known[np.lexsort(known.T[::-1])], ready.m)
    return miners.named(rows.withColumn("support", F.lit(0)), ready.dictionary, ready.names).select("itemset")


_PAIRS = mining_sql("order_profile", SUPPORT["order_profile"], "")
_JOIN = "j as (select split_part(a.itemset, '|', 1) as x, split_part(a.itemset, '|', 2) as y, split_part(b.itemset, '|', 2) as z from res a join res b on a.k = 2 and b.k = 2 and split_part(a.itemset, '|', 1) = split_part(b.itemset, '|', 1) and split_part(a.itemset, '|', 2) < split_part(b.itemset, '|', 2))"
for _m in ("equi", "bitmap", "sorted_run"):
    add(f"prefix_join_{_m}_k3__order_profile", partial(prefix_join, _m, None), f"{_PAIRS}, {_JOIN} select x || '|' || y || '|' || z as itemset from j")
for _p in ("semi_join", "binary_search"):
    add(f"pruned_{_p}_k3__order_profile", partial(prefix_join, "equi", _p), f"{_PAIRS}, {_JOIN} select x || '|' || y || '|' || z as itemset from j semi join (select itemset from res where k = 2) p on p.itemset = y || '|' || z")


# Miners, variants and baselines.


def mined(run: Callable, db: str, support: str, options: dict, spark: SparkSession, sf_dir: str) -> DataFrame:
    return run(DATABASES[db](spark, sf_dir), support, **options).frame


def add_mining(name: str, run: Callable, db: str, support: str, **options) -> None:
    add(f"{name}__{db}", partial(mined, run, db, support, options), mining_sql(db, support))


for _db in DATABASES:
    add_mining("mine_tree", miners.mine_prefix_tree, _db, SUPPORT[_db])
    add_mining("mine_bitmap", miners.mine_bitmap_itemsets, _db, SUPPORT[_db])
    add_mining("mine_hscan", baselines.mine_horizontal_scan, _db, BASELINE_SUPPORT[_db])
    add_mining("mine_fpgrowth", baselines.mine_pattern_growth, _db, BASELINE_SUPPORT[_db])
    add_mining("mine_fpgrowth_grouped", baselines.mine_pattern_growth, _db, BASELINE_SUPPORT[_db], impl="grouped")
for _db in DATABASES:
    add_mining("mine_tree_host", miners.mine_prefix_tree, _db, BASELINE_SUPPORT[_db], counter="codegen")
for _db in DATABASES:
    add_mining("mine_ttrie", baselines.mine_transaction_trie, _db, BASELINE_SUPPORT[_db])
add_mining("mine_tree_table16", miners.mine_prefix_tree, "customer_part_names", "0.10", counter="table16")
add_mining("mine_tree_tranlist", miners.mine_prefix_tree, "customer_part_names", "0.10", carry="tranlist")
add_mining("mine_tree_items", miners.mine_prefix_tree, "customer_part_names", "0.10", carry="items")
add_mining("mine_tree_no_prune", miners.mine_prefix_tree, "order_profile", "0.01", prune="none")
add_mining("mine_tree_vertical_pairs", miners.mine_prefix_tree, "order_parts", "0.0001", pair_strategy="vertical")
add_mining("mine_tree_compressed", miners.mine_prefix_tree, "order_parts", "0.0001", encoding="auto")
add_mining("mine_sql_bitmaps", miners.mine_prefix_tree, "order_brands", "0.005", counter="sql_bitmap")
add_mining("mine_hscan_join", baselines.mine_horizontal_scan, "order_brands", "0.005", relational=True)
add_mining("mine_hscan_serial", baselines.mine_horizontal_scan, "order_brands", "0.005", partitions=1)
add_mining("mine_bitmap_sorted_run", miners.mine_bitmap_itemsets, "order_profile", "0.01", join="sorted_run")
add_mining("mine_bitmap_equi_join", miners.mine_bitmap_itemsets, "order_profile", "0.01", join="equi")
add_mining("mine_bitmap_binary_search", miners.mine_bitmap_itemsets, "order_profile", "0.01", prune="binary_search")
add_mining("mine_bitmap_tables", miners.mine_bitmap_itemsets, "order_brands", "0.001", join="bitmap")
add_mining("mine_bitmap_tables", miners.mine_bitmap_itemsets, "customer_part_names", "0.20", join="bitmap")
add_mining("mine_bitmap_vertical_pairs", miners.mine_bitmap_itemsets, "order_parts", "0.0001", pair_strategy="vertical")
add_mining("mine_bitmap_vertical_pairs", miners.mine_bitmap_itemsets, "customer_parts", "0.003", pair_strategy="vertical")
add_mining("mine_tree_vertical_pairs", miners.mine_prefix_tree, "customer_parts", "0.003", pair_strategy="vertical")
add_mining("mine_tree_deep", miners.mine_prefix_tree, "doc_words", "0.30")
add_mining("mine_auto", miners.mine, "order_profile", "0.01")
add_mining("mine_auto", miners.mine, "order_parts", "0.0001")

#: The sweeps of thresholds, beside those above.
SWEEPS = {
    "customer_parts": ("0.002", "0.004", "0.01"), "customer_part_names": ("0.20", "0.30", "0.50"), "order_parts": ("0.0002", "0.0005", "0.001"),
    "order_profile": ("0.02", "0.05", "0.10", "0.20"), "embedding_signs": ("0.25", "0.30"), "order_brands": ("0.005", "0.01"), "hour_users": ("0.005", "0.02"),
}


def sweep(db: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """(support, k, itemsets): level sizes at every threshold. The lowest is mined; a higher one keeps what reaches its count."""
    data = DATABASES[db](spark, sf_dir)
    n, every = layout.transactions(data), (SUPPORT[db], *SWEEPS[db])
    counts = spark.createDataFrame([(s, measures.support_count(s, n)) for s in every], "min_support string, count bigint")
    sizes = miners.sizes_above(data, [measures.support_count(s, n) for s in every], n)
    return sizes.join(F.broadcast(counts), "count").select("min_support", "k", "itemsets")


for _db, _more in SWEEPS.items():
    _all = sorted((SUPPORT[_db], *_more), key=float)
    _rows = ", ".join(f"('{s}')" for s in _all)
    add(f"sweep__{_db}", partial(sweep, _db), mining_sql(_db, _all[0], f"select s as min_support, k, count(*)::bigint as itemsets from res, (values {_rows}) t(s), size where support >= cast(ceil(cast(s as decimal(12, 6)) * n) as bigint) group by s, k"))


def level_counts(db: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return miners.mine_prefix_tree(DATABASES[db](spark, sf_dir), SUPPORT[db]).level_counts(spark)


def level_counts_sql(db: str, support: str) -> str:
    """Joins of equal prefixes, candidates whose subsets are all frequent, and frequent sets, for each level; one level more than there are itemsets."""
    return mining_sql(db, support, """, cut_up as (select k, itemset, string_split(itemset, '|') as items from res),
ends as (select k, itemset, items, array_to_string(items[1 : k - 1], '|') as prefix, items[k] as last from cut_up),
pairs as (select a.k + 1 as k, list_append(a.items, b.last) as items from ends a join ends b on a.k = b.k and a.prefix = b.prefix and a.last < b.last),
numbered as (select row_number() over () as no, k, items from pairs where k > 2),
missing as (select distinct no from (select no, k, array_to_string(list_filter(items, lambda x, i: i <> drop_at), '|') as subset from (select no, k, items, unnest(range(1, k - 1)) as drop_at from numbered)) s
  where not exists (select 1 from res r where r.k = s.k - 1 and r.itemset = s.subset)),
joined as (select k, count(*)::bigint as joined from pairs group by k),
kept as (select k, count(*)::bigint as candidates from numbered anti join missing using (no) group by k union all select k, joined from joined where k = 2),
sizes as (select k, count(*)::bigint as frequent from res group by k)
select 1 as k, frequent as joined, frequent as candidates, frequent from sizes where k = 1
union all select (s.k + 1)::int, coalesce(j.joined, 0), coalesce(c.candidates, 0), coalesce(n.frequent, 0) from sizes s left join joined j on j.k = s.k + 1 left join kept c on c.k = s.k + 1 left join sizes n on n.k = s.k + 1 where s.frequent > 1""")


for _db in ("order_profile", "customer_part_names", "order_parts"):
    add(f"level_counts__{_db}", partial(level_counts, _db), level_counts_sql(_db, SUPPORT[_db]))


# Measures.


def layout_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.profiles(spark, {name: f(spark, sf_dir) for name, f in DATABASES.items()})


_PROFILE = " union all ".join(f"""select '{d}' as db, count(distinct tid) as n, count(distinct item) as m, count(*) as pairs, sum(length(item) + 1) as chars from ({s})""" for d, s in DATABASE_SQL.items())
add("layout_profile__all", layout_profile, f"""select db, n, m, round(pairs / n, 9) as avg_len, round(pairs / n / m, 9) as density, (4 * pairs)::bigint as horizontal_bytes, chars::bigint as text_bytes,
(m * ((n + 127) // 128) * 16)::bigint as bitmap_bytes, round((m * ((n + 127) // 128) * 16) / (4 * pairs), 9) as layout_ratio from ({_PROFILE})""")


def probe_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the lines of each number: a probe among the bitmaps of its suppliers over its parts."""
    lines = table(spark, sf_dir, "lineitem").groupBy("l_linenumber").agg(F.count_distinct("l_suppkey").alias("m"), F.count_distinct("l_partkey").alias("items"))
    return metrics.probe_cost(spark, [(r["m"], r["items"]) for r in lines.collect()])


add("probe_cost", probe_cost, "select m, items, round(log2(m) * ((items + 127) // 128) * 16)::bigint as bytes from (select count(distinct l_suppkey)::bigint as m, count(distinct l_partkey)::bigint as items from lineitem group by l_linenumber)")
add("density__hour_users", lambda spark, sf_dir: relational.density_profile(DATABASES["hour_users"](spark, sf_dir)), f"select count(distinct tid)::bigint as n, count(distinct item)::bigint as m, count(*)::bigint as pairs, round(count(*) / count(distinct tid), 9) as avg_len, round(count(*) / count(distinct tid) / count(distinct item), 9) as density from ({DATABASE_SQL['hour_users']})")


def approx_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The exact number of items, and whether the estimate is within 10 % (five of its standard errors) of it."""
    data = DATABASES["doc_words"](spark, sf_dir)
    exact = data.agg(F.count_distinct("item").alias("exact"))
    return relational.approx_items(data).crossJoin(exact).select("exact", (F.abs(F.col("items") - F.col("exact")) <= 0.1 * F.col("exact")).alias("close"))  # one row each


add("approx_items__doc_words", approx_items, f"select count(distinct item)::bigint as exact, true as close from ({DATABASE_SQL['doc_words']})")


def work_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    data = DATABASES["order_profile"](spark, sf_dir)
    ready = miners.prepare(data, SUPPORT["order_profile"])
    return metrics.work_units(spark, miners.mine_prefix_tree(data, ready=ready), ready.stats.pairs, ready.m)


add("work_units__order_profile", work_units)


def timings_split(db: str, support: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transfer, candidate and counting time of the five systems that are compared, each of which mines all levels by its own method at any size."""
    data = DATABASES[db](spark, sf_dir).persist()
    runs = {
        "bitmap": miners.mine_bitmap_itemsets, "tree": miners.mine_prefix_tree, "tree_host": partial(miners.mine_prefix_tree, counter="codegen"),
        "scan": baselines.mine_horizontal_scan, "trie": baselines.mine_transaction_trie,
    }
    return metrics.timings_split(spark, {name: partial(run, data, support, walk=False) for name, run in runs.items()})


for _db, _support in (("order_profile", "0.05"), ("customer_parts", "0.003"), ("customer_part_names", "0.30"), ("order_parts", "0.0001")):
    add("timings_split" if _db == "order_profile" else f"timings_split__{_db}", partial(timings_split, _db, _support))


# Derived sets and surrounding operators.


def derived_from(step: Callable[[DataFrame, int], DataFrame], db: str, support: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    found = miners.mine_prefix_tree(DATABASES[db](spark, sf_dir), support)
    return step(found.frame, found.n)


def add_derived(name: str, step: Callable[[DataFrame, int], DataFrame], select: str, db: str = "order_profile", support: str = "0.02") -> None:
    add(f"{name}__{db}", partial(derived_from, step, db, support), mining_sql(db, support, select))


_SMALLER = """, part as (select itemset, k, support, string_split(itemset, '|') as items, unnest(range(1, k + 1)) as drop_at from res where k > 1),
sub as (select itemset, k, support, array_to_string(list_filter(items, lambda x, i: i <> drop_at), '|') as subset, items[drop_at] as item from part)"""
add_derived("closed", lambda r, n: derived.closed(r), f"{_SMALLER} select k, itemset, support from res r where not exists (select 1 from sub s where s.subset = r.itemset and s.support = r.support)", support="0.01")
add_derived("maximal", lambda r, n: derived.maximal(r), f"{_SMALLER} select k, itemset, support from res r where not exists (select 1 from sub s where s.subset = r.itemset)", support="0.01")
_RULES = f"""{_SMALLER}, ru as (select s.subset as antecedent, s.item as consequent, s.support, l.support as ls, s.support / l.support as c, o.support / n::double as share, n from sub s join res l on l.itemset = s.subset join res o on o.itemset = s.item, size)
select antecedent, consequent, support, round(c, 9) as confidence, round(c / share, 9) as lift, round(support / n::double - ls / n::double * share, 9) as leverage, case when support < ls then round((1 - share) / (1 - c), 9) end as conviction from ru where round(c, 9) >= 0.3 and round(c / share, 9) >= 1.0"""
add_derived("rules", lambda r, n: derived.association_rules(r, n, 0.3, 1.0), _RULES)
add_derived("dependencies", lambda r, n: derived.exact_dependencies(r, n), f"{_SMALLER} select s.subset as antecedent, s.item as consequent, s.support from sub s join res l on l.itemset = s.subset and l.support = s.support", db="order_profile", support="0.001")
add_derived("refine_up", lambda r, n: miners.refine(r, measures.support_count("0.05", n)), "select k, itemset, support from res, size where support >= cast(ceil(0.05 * n) as bigint)")
add_derived("topk", lambda r, n: derived.top_k(r, 10), "select k, itemset, support, place::int as place from (select *, row_number() over (partition by k order by support desc, itemset) as place from res) where place <= 10")
add_derived("curve", lambda r, n: derived.level_curve(r), "select k, itemsets, top_support, (sum(itemsets) over (order by k))::bigint as running from (select k, count(*)::bigint as itemsets, max(support) as top_support from res group by k)")
add_derived("ratio", lambda r, n: derived.ratio_to_top(r), "select k, itemset, support, round(support / max(support) over (partition by k), 9) as ratio from res")


def refine_down(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From 5 % down to 2 %, on a store that was kept at 1 %."""
    kept = miners.keep(DATABASES["order_profile"](spark, sf_dir), "0.01")
    high = kept.mine("0.05")
    return miners.lower(kept, measures.support_count("0.02", high.n)).frame


add("refine_down__order_profile", refine_down, mining_sql("order_profile", "0.02"))


def refine_below(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Below the threshold that the store was kept for."""
    kept = miners.keep(DATABASES["order_profile"](spark, sf_dir), "0.05")
    return miners.lower(kept, measures.support_count("0.02", kept.ready.n)).frame


add("refine_below__order_profile", refine_below, mining_sql("order_profile", "0.02"))


def set_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a lower threshold adds, by two miners that must agree."""
    data = DATABASES["order_profile"](spark, sf_dir).persist()
    low, high = miners.mine_prefix_tree(data, "0.02").frame, miners.mine_bitmap_itemsets(data, "0.05").frame
    return derived.between(low, high)


add("set_ops__order_profile", set_ops, mining_sql("order_profile", "0.02", "select k, itemset, support from res, size where support < cast(ceil(0.05 * n) as bigint)"))


def miner_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows in which four miners differ from the prefix-tree miner: none."""
    data = DATABASES["order_brands"](spark, sf_dir).persist()
    base = miners.mine_prefix_tree(data, "0.005").frame
    others = {"bitmap": miners.mine_bitmap_itemsets, "scan": baselines.mine_horizontal_scan, "trie": baselines.mine_transaction_trie, "growth": baselines.mine_pattern_growth}
    found = [derived.diff(base, run(data, "0.005").frame).agg(F.count("*").alias("differences")).withColumn("miner", F.lit(name)) for name, run in others.items()]
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out


add("miner_diff__order_brands", miner_diff, "select m as miner, 0::bigint as differences from (values ('bitmap'), ('scan'), ('trie'), ('growth')) t(m)")

_FACTS = "(select r_name, c_mktsegment, o_orderstatus from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"
_COLS = ["r_name", "c_mktsegment", "o_orderstatus"]
_GROUPED = "select (case when gr = 0 then 1 else 0 end + case when gc = 0 then 1 else 0 end + case when go = 0 then 1 else 0 end)::int as k, concat_ws('|', case when gc = 0 then 'c_mktsegment=' || c_mktsegment end, case when go = 0 then 'o_orderstatus=' || o_orderstatus end, case when gr = 0 then 'r_name=' || r_name end) as itemset, support from (select r_name, c_mktsegment, o_orderstatus, grouping(r_name) as gr, grouping(c_mktsegment) as gc, grouping(o_orderstatus) as go, count(*)::bigint as support from {facts} group by {how}) where gr + gc + go < 3"
add("cube_crosscheck", lambda spark, sf_dir: relational.cube_supports(order_facts(spark, sf_dir).select(*_COLS), _COLS), _GROUPED.format(facts=_FACTS, how="cube(r_name, c_mktsegment, o_orderstatus)"))
add("rollup_supports", lambda spark, sf_dir: relational.rollup_supports(order_facts(spark, sf_dir).select(*_COLS), _COLS), _GROUPED.format(facts=_FACTS, how="rollup(r_name, c_mktsegment, o_orderstatus)"))
add("grouping_sets_supports", lambda spark, sf_dir: relational.grouping_set_supports(order_facts(spark, sf_dir).select(*_COLS), _COLS, [["r_name", "o_orderstatus"], ["c_mktsegment"]]), _GROUPED.format(facts=_FACTS, how="grouping sets ((r_name, o_orderstatus), (c_mktsegment))"))


def constrained(spark: SparkSession, sf_dir: str) -> DataFrame:
    data = DATABASES["order_profile"](spark, sf_dir).persist()
    kept = builders.without_items(builders.with_items(data, ["reg=ASIA"]), ["st=P"])
    return kept.groupBy("item").agg(F.count("*").alias("support"))


add("constraint_filter__order_profile", constrained, f"""with db as ({DATABASE_SQL['order_profile']}) select item, count(*)::bigint as support from db where tid in (select tid from db where item = 'reg=ASIA') and tid not in (select tid from db where item = 'st=P') group by item""")
add("json_items__events", lambda spark, sf_dir: builders.json_items(table(spark, sf_dir, "events"), "user_id", "props", "$.k").groupBy("item").agg(F.count("*").alias("support")), "select json_extract_string(props, '$.k') as item, count(distinct user_id)::bigint as support from events where json_extract_string(props, '$.k') is not null group by 1")


def intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events in spans of 90 minutes that start every 6 hours of the first ten days."""
    starts = spark.range(40).select(F.col("id").cast("int").alias("span"), (F.lit("2024-01-01 00:30:00").cast("timestamp") + F.make_interval(hours=F.col("id").cast("int") * 6)).alias("start"))
    spans = starts.withColumn("end", F.col("start") + F.expr("interval 90 minutes"))
    return relational.events_in_windows(table(spark, sf_dir, "events").select("ts", "user_id"), spans).groupBy("span").agg(F.count("*").alias("events"), F.count_distinct("user_id").alias("users"))


add("interval_join__events", intervals, "select s::int as span, count(*)::bigint as events, count(distinct user_id)::bigint as users from events join range(40) t(s) on ts >= timestamp '2024-01-01 00:30:00' + s * interval 6 hour and ts < timestamp '2024-01-01 00:30:00' + s * interval 6 hour + interval 90 minute group by s")


def as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    days = table(spark, sf_dir, "events").select(F.date_trunc("day", "ts").alias("batch_time")).distinct()
    changes = spark.createDataFrame([("2024-01-03 00:00:00", 5), ("2024-01-10 12:00:00", 8), ("2024-01-20 00:00:00", 3)], "since string, min_count int").select(F.col("since").cast("timestamp").alias("since"), "min_count")
    return relational.threshold_as_of(days, changes).select(F.date_format("batch_time", "yyyy-MM-dd").alias("day"), F.coalesce("min_count", F.lit(0)).alias("min_count"))


add("as_of_threshold__events", as_of, "select strftime(d, '%Y-%m-%d') as day, (case when d >= timestamp '2024-01-20 00:00:00' then 3 when d >= timestamp '2024-01-10 12:00:00' then 8 when d >= timestamp '2024-01-03 00:00:00' then 5 else 0 end)::int as min_count from (select distinct date_trunc('day', ts) as d from events)")


def sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The SQL surface: subsets of the three-item sets, with functions called by name."""
    sqlapi.register(spark)
    found = miners.mine_prefix_tree(DATABASES["order_profile"](spark, sf_dir), "0.05").frame
    return spark.sql("select r.itemset, s.subset, support_count('0.07', 100) as seven, popcount16(r.support) as ones from {found} r, lateral itemset_subsets(r.itemset) s where r.k = 3", found=found)


add("sql_functions__order_profile", sql_functions, mining_sql("order_profile", "0.05", f"{_SMALLER} select itemset, subset, 7::bigint as seven, bit_count(support)::int as ones from sub where k = 3"))


# Streams, replayed from the events table.


def shared_folder(spark: SparkSession, name: str) -> str:
    cut(spark.range(1))  # makes sure that there is a checkpoint folder
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{uuid.uuid4().hex}"


def events_path(sf_dir: str) -> str:
    """A pattern, since a stream's plain path must be a folder and the table may be one file."""
    return f"{sf_dir}/event[s].parquet"


def replayed(kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windowed counts of the replayed stream, as they stand at its end."""
    folder = shared_folder(spark, f"stream-{kind}")
    counts = streams.stream_item_counts(streams.event_stream(spark, events_path(sf_dir)), kind)
    query = counts.writeStream.outputMode("complete").foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(f"{folder}/out")).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{folder}/out").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "item", "events")


add("stream_tumbling", partial(replayed, "tumbling"), "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') as start, user_id::varchar as item, count(*)::bigint as events from events group by all")
add("stream_sliding", partial(replayed, "sliding"), "select strftime(date_trunc('hour', ts) - o * interval 1 hour, '%Y-%m-%d %H:%M:%S') as start, user_id::varchar as item, count(*)::bigint as events from events, range(2) t(o) group by all")
add("stream_session", partial(replayed, "session"), """with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as new from events),
s as (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) as no from g)
select strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, user_id::varchar as item, count(*)::bigint as events from s group by user_id, no""")


def stream_hour_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    miner = streams.stream_mine(streams.event_stream(spark, events_path(sf_dir)), shared_folder(spark, "stream-mine"), SUPPORT["hour_users"], max_k=None)
    return miner.result().frame


add("stream_hour_users", stream_hour_users, mining_sql("hour_users", SUPPORT["hour_users"]))


def stream_heavy(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = shared_folder(spark, "stream-heavy")
    top = streams.heavy_users(streams.event_stream(spark, events_path(sf_dir)), 3)
    query = top.writeStream.outputMode("update").foreachBatch(lambda df, i: df.withColumn("batch", F.lit(i)).write.mode("append").parquet(f"{folder}/out")).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.read.parquet(f"{folder}/out")
    last = rows.groupBy("user_id").agg(F.max("batch").alias("batch"))
    return rows.join(last, ["user_id", "batch"]).select("user_id", "event_type", "events")


add("stream_heavy_users", stream_heavy, "select user_id, event_type, events from (select user_id, event_type, count(*)::bigint as events, row_number() over (partition by user_id order by count(*) desc, event_type) as p from events group by user_id, event_type) where p <= 3")


def queries() -> dict[str, Query]:
    return dict(FOUND)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
