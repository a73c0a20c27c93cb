from pyspark.sql import functions as F

from bsprefine import algorithms as A
from bsprefine.accuracy import equal
from bsprefine.graph import Batch, Graph
from bsprefine.operators.full import run_full
from bsprefine.sources import edge_list, literal
from bsprefine.streaming import Service


def test_service_skips_repeats_and_puts_late_rows_aside(spark):
    graph = Graph.of(literal(spark, [(0, 1), (1, 2), (2, 0)]))
    service = Service(run_full(graph, A.rank(), 2), allowed_delay="1 day", policy="refine")
    schema = "op string, src bigint, dst bigint, w bigint, seq bigint, ts string"
    rows = lambda *x: spark.createDataFrame(list(x), schema).withColumn("ts", F.to_timestamp("ts"))
    service.take(rows(("add", 0, 2, 1, 1, "2024-01-10"), ("add", 2, 1, 1, 2, "2024-01-10")), 0)
    service.take(rows(("del", 0, 1, 1, 9, "2024-01-10")), 0)  # batch 0 again
    service.take(rows(("add", 0, 2, 1, 1, "2024-01-10"), ("del", 1, 2, 1, 3, "2024-01-11"), ("del", 2, 0, 1, 4, "2023-01-01")), 1)
    truth = graph.apply(Batch(literal(spark, [(0, 2), (2, 1)]), literal(spark, [(1, 2)])))
    assert equal(service.run, run_full(truth, A.rank(), 2))
    assert [r.seq for r in service.late[0].collect()] == [4] and service.version == 2


def test_edge_list_forms(spark, tmp_path):
    (tmp_path / "a.txt").write_text("1 2 5\n3 4\nx y\n\n 5\t6\t7 \n")
    assert {tuple(r) for r in edge_list(spark, str(tmp_path / "a.txt")).collect()} == {(1, 2, 5), (3, 4, 1), (5, 6, 7)}
    (tmp_path / "a.csv").write_text("1,2,5\n3,4,\n")
    assert {tuple(r) for r in edge_list(spark, str(tmp_path / "a.csv"), "csv").collect()} == {(1, 2, 5), (3, 4, 1)}
    (tmp_path / "a.json").write_text('{"src":1,"dst":2}\n')
    assert {tuple(r) for r in edge_list(spark, str(tmp_path / "a.json"), "json").collect()} == {(1, 2, 1)}
