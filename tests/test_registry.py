"""Registered queries as a driver calls them, several in one session."""

import datetime

from chainrelay.registry import QUERIES


def test_each_query_reads_its_table_itself(spark, tmp_path):
    """The second query of a session sees the table as it is then, not what the first one built on it."""
    orders = lambda years: spark.createDataFrame([(datetime.datetime(y, 1, 2), p, s) for y in range(1992, 1992 + years) for p in ("1-URGENT", "2-HIGH") for s in "FO"], "o_orderdate timestamp, o_orderpriority string, o_orderstatus string")
    parts = lambda n: spark.createDataFrame([(i, f"t{i % 2}", f"b{i % 3}", i % 2) for i in range(n)], "p_partkey long, p_type string, p_brand string, p_size int")
    d, seen = f"file://{tmp_path}", []
    for years, n in ((2, 6), (4, 9)):
        orders(years).coalesce(1).write.mode("overwrite").parquet(f"{d}/orders.parquet")
        parts(n).coalesce(1).write.mode("overwrite").parquet(f"{d}/part.parquet")
        frontier = QUERIES["size_chaincover"](spark, d).first()["value"]
        seen.append((frontier, QUERIES["degree_profile"](spark, d).count(), QUERIES["graph_profile"](spark, d).first()["vertices"]))
    assert seen[0][0] < seen[1][0] and seen[0][1] < seen[1][1] and seen[0][2] < seen[1][2] and seen[1][1] == seen[1][2]
