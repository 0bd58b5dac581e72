import pytest
from pyspark.sql import functions as F

from chunkwise.sources import external, layout, tables

ROWS = "k bigint, name string, v double"


@pytest.mark.parametrize("kind", ["csv", "json"])
def test_text_round_trip(spark, tmp_path, kind):
    rows = spark.createDataFrame([(1, "a,\"b", 1.5), (2, None, None), (3, "é", -0.25)], ROWS)
    external.export_text(rows, str(tmp_path / "x"), kind)
    good, bad = external.import_text(spark, str(tmp_path / "x"), ROWS, kind)
    assert sorted(map(tuple, good.collect())) == sorted(map(tuple, rows.collect())) and bad.count() == 0


def test_malformed_lines_are_kept_apart(spark, tmp_path):
    (tmp_path / "in.csv").write_text("k,name,v\n1,a,1.0\nx,b,2.0\n3,c,zz\n")
    good, bad = external.import_text(spark, str(tmp_path / "in.csv"), ROWS)
    assert [tuple(r) for r in good.collect()] == [(1, "a", 1.0)] and sorted(r["line"] for r in bad.collect()) == ["3,c,zz", "x,b,2.0"]
    (tmp_path / "in.json").write_text('{"k": 1, "name": "a", "v": 1.0}\n{"k": \n')
    good, bad = external.import_text(spark, str(tmp_path / "in.json"), ROWS, "json")
    assert good.count() == 1 and bad.collect()[0]["line"].startswith('{"k":')
    with pytest.raises(ValueError):
        external.import_text(spark, "x", ROWS, "xml")


def test_relational_source(spark, tmp_path):
    url = f"jdbc:derby:{tmp_path / 'db'};create=true"
    spark.range(100).selectExpr("id as K", "concat('n', id) as NAME").write.jdbc(url, "fact", properties={"driver": "org.apache.derby.iapi.jdbc.AutoloadedDriver"})
    got = external.jdbc(spark, url, "fact", "K", 4, driver="org.apache.derby.iapi.jdbc.AutoloadedDriver")
    assert got.rdd.getNumPartitions() == 4 and got.agg(F.sum("k")).first()[0] == 4950
    plan = got.where("k > 90").select("name")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and got.where("k > 90").count() == 9


def test_chunk_source_reads_and_prunes(spark, sf, tmp_path):
    fact = layout.with_chunks_hashed(layout.with_partition(tables.lineorder(spark, sf), "lo_orderkey", 3), 2, ["lo_orderkey", "lo_linenumber"])
    layout.write_chunks(fact, str(tmp_path / "c"))
    got = external.chunk_files(spark, str(tmp_path / "c"), fact.schema)
    assert got.count() == fact.count() and got.rdd.getNumPartitions() == 6
    one = external.chunk_files(spark, str(tmp_path / "c"), fact.schema, parts=(1,), chunks=(0, 5))
    assert one.rdd.getNumPartitions() == 1 and one.count() == fact.where("part_id = 1 and chunk_id = 0").count()
    assert got.agg(F.sum("lo_revenue")).first() == fact.agg(F.sum("lo_revenue")).first()
    assert external.chunk_files(spark, str(tmp_path / "none"), fact.schema).count() == 0
