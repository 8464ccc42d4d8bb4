"""The hand database of the worked examples."""

from itemsmith.sources.transactions import clean

HAND = {1: "ABC", 2: "ABCD", 3: "ACD", 4: "BC", 5: "ABD", 6: "CE"}


def database(spark, transactions):
    return clean(spark.createDataFrame([(t, i) for t, items in transactions.items() for i in items], "tid bigint, item string"))
