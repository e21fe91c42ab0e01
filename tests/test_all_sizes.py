from test_queries import test_query_gives_the_rows_of_its_sql as agrees
from tidemine.queries import queries


def test_brute_force_has_the_set_of_all_five(spark, sf):
    agrees(spark, sf, "bruteforce_w6")


def test_mining_from_sql_has_sets_of_more_than_five(spark):
    from tidemine.plans.sqlapi import register

    register(spark)
    items = [f"i{k}" for k in range(7)]
    spark.createDataFrame([(i, items) for i in range(1, 41)], "tx_index bigint, items array<string>").createOrReplaceTempView("long_baskets")
    call = "SELECT itemset FROM mine_itemsets(TABLE(SELECT tx_index, items FROM long_baskets) WITH SINGLE PARTITION ORDER BY (tx_index), 0.5{})"
    found = [r.itemset for r in spark.sql(call.format("")).collect()]
    assert "|".join(items) in found and len(found) == 2**7 - 1
    assert max(r.itemset.count("|") for r in spark.sql(call.format(", 3")).collect()) == 2


def test_the_query_and_the_stream_have_sets_of_several_sizes(spark):
    from pyspark.sql import functions as F

    for name in ("sql_mine_itemsets_all", "stream_first_pass"):
        rows = queries()[name](spark, "/root/testdata/sf0.001")
        assert rows.agg(F.max(F.size(F.split("itemset", "[|]")))).first()[0] > 1
