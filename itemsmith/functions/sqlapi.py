"""SQL surface: functions and table functions under names that SQL can call."""

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from .measures import popcount_table, probe_bytes, support_count


@udtf(returnType="subset string")
class ItemsetSubsets:
    """All subsets of an itemset with one item less."""

    def eval(self, itemset: str):
        items = itemset.split("|") if itemset else []
        for i in range(len(items)):
            if len(items) > 1:
                yield ("|".join(items[:i] + items[i + 1 :]),)


@udtf(returnType="item string, place int")
class ItemsetItems:
    """The items of an itemset with their places."""

    def eval(self, itemset: str):
        for i, item in enumerate(itemset.split("|") if itemset else []):
            yield item, i


def register(spark: SparkSession) -> None:
    """support_count(fraction, n), probe_bytes(m, items), popcount16(word), or_bits(words), itemset_subsets(itemset), itemset_items(itemset)."""
    table = popcount_table()

    @pandas_udf("int")
    def popcount16(words: pd.Series) -> pd.Series:
        """Ones of 64-bit words by the 16-bit table."""
        return pd.Series(table[words.to_numpy(np.int64).view(np.uint16).reshape(-1, 4)].sum(1, dtype=np.int32))

    @pandas_udf("bigint")
    def or_bits(words: pd.Series) -> int:
        return int(np.bitwise_or.reduce(words.to_numpy(np.int64))) if len(words) else 0

    spark.udf.register("support_count", lambda f, n: support_count(f, n), "bigint")
    spark.udf.register("probe_bytes", lambda m, i: float(probe_bytes(m, i)), "double")
    spark.udf.register("popcount16", popcount16)
    spark.udf.register("or_bits", or_bits)
    spark.udtf.register("itemset_subsets", ItemsetSubsets)
    spark.udtf.register("itemset_items", ItemsetItems)


