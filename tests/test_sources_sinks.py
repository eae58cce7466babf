"""Files of other formats read back as they were written; sinks write in parallel and each batch once."""

import pytest

from gridpulse.model import from_events, loads
from gridpulse.sources import shared, sinks, tables


def rows_of(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize("kind", ["csv", "json"])
def test_readers_give_back_what_was_written(spark, sf_dir, tmp_path, kind):
    rows = tables.events(spark, sf_dir).where("event_id < 200")
    writer = rows.repartition(3).write.option("timestampNTZFormat", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS")
    (writer.option("header", True).option("escape", '"') if kind == "csv" else writer).format(kind).save(str(tmp_path / kind))
    back = getattr(tables, kind)(spark, str(tmp_path / kind), tables.SCHEMAS["events"])
    assert back.schema.simpleString() == rows.schema.simpleString()
    assert rows_of(from_events(back)) == rows_of(from_events(rows))


def test_stream_reader(spark, sf_dir, tmp_path):
    tables.events(spark, sf_dir).repartition(3).write.parquet(str(tmp_path / "in"))
    fed = tables.stream(spark, str(tmp_path / "in"), tables.SCHEMAS["events"], 2)
    query = fed.writeStream.format("memory").queryName("gp_fed").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("gp_fed").count() == tables.events(spark, sf_dir).count() and len([p for p in query.recentProgress if p["numInputRows"]]) == 2


def test_kafka_reader_needs_its_package(spark):
    with pytest.raises(Exception, match="(?i)kafka"):
        tables.kafka(spark, "localhost:1", "t", "a int")


def test_parquet_by_column_and_nothing(spark, sf_dir, tmp_path):
    rows = loads(spark, sf_dir)
    sinks.parquet(rows.repartition(4), str(tmp_path / "p"), ("house_id",))
    assert {p.name for p in (tmp_path / "p").glob("house_id=*")} == {f"house_id={h}" for h in range(3)}
    assert rows_of(spark.read.parquet(str(tmp_path / "p")).select(rows.columns)) == rows_of(rows)
    sinks.nothing(rows)


def test_bucketed_tables_join_without_an_exchange(spark, sf_dir):
    rows = loads(spark, sf_dir)
    for name in ("gp_a", "gp_b"):
        sinks.bucketed(rows, name, "plug_key", 4)
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        joined = spark.table("gp_a").groupBy("plug_key").count().join(spark.table("gp_b"), "plug_key")
        assert joined.count() == rows.count()
        assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        for name in ("gp_a", "gp_b"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_a_batch_that_is_run_again_is_written_once(spark, sf_dir, tmp_path):
    rows = loads(spark, sf_dir)
    write = sinks.by_batch(str(tmp_path / "b"))
    for batch in (0, 1, 1, 0):
        write(rows.where(f"house_id = {batch}"), batch)
    assert rows_of(spark.read.parquet(str(tmp_path / "b")).drop("batch").select(rows.columns)) == rows_of(rows.where("house_id < 2"))


def test_a_cluster_has_to_name_its_shared_folder():
    class Conf:
        def get(self, key, default):
            return default

    class Session:
        conf = Conf()
        sparkContext = type("Context", (), {"master": "spark://host:7077"})()

    with pytest.raises(ValueError, match="checkpoint"):
        shared.folder(Session())
