"""Queries against their SQL on small tables that are read in pieces, tie, or lack values."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from blockpar.streaming import stream


def both(spark, folder, name, table):
    """The query's rows, and those of its SQL by one thread, which reads the table in order."""
    con = duckdb.connect(config={"threads": 1})
    con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{folder}/{table}.parquet')")
    key = lambda r: tuple((v is not None, v) for v in r)
    got = [tuple(r) for r in __spark_entry__.queries()[name](spark, str(folder)).collect()]
    return sorted(got, key=key), sorted(con.execute(__spark_entry__.oracle_sql()[name]).fetchall(), key=key)


@pytest.fixture
def small_pieces(spark):
    """Files are read in pieces of a few kB, and written without joining small ones, as large ones are at the usual sizes."""
    small = {"spark.sql.files.maxPartitionBytes": "4000", "spark.sql.files.openCostInBytes": "4000", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    kept = {k: spark.conf.get(k) for k in small}
    for k, v in small.items():
        spark.conf.set(k, v)
    yield
    for k, v in kept.items():
        spark.conf.set(k, v)


@pytest.mark.parametrize("rows", [0, 1, 5000])
def test_places_in_sorted_runs_hold_when_files_are_read_in_pieces(spark, small_pieces, tmp_path, rows):
    sql = f"SELECT (i * 7919 % 10007)::BIGINT AS event_id, TIMESTAMP '2024-01-01' + to_seconds(i) AS ts, CASE WHEN i % 50 <> 0 THEN i * 31 % 97 END::BIGINT AS user_id, 'view' AS event_type, 1.5::DOUBLE AS value, '{{}}' AS props FROM range({rows}) t(i)"
    duckdb.connect().execute(f"COPY ({sql}) TO '{tmp_path}/events.parquet'")
    got, want = both(spark, tmp_path, "s18_sorted_runs", "events")
    assert got == want


def test_each_run_has_places_of_its_own(spark, small_pieces, tmp_path):
    spark.range(2000).select((F.col("id") * 37 % 501).alias("k"), "id").repartition(2).write.parquet(f"{tmp_path}/in")
    source = spark.readStream.schema("k bigint, id bigint").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    stream.sorted_runs(source, f"{tmp_path}/runs", "k", "id")
    got = [tuple(r) for r in stream.read_runs(spark, f"{tmp_path}/runs").select("run", "at", "k", "id").collect()]
    assert {r[0] for r in got} == {0, 1} and sorted(r[3] for r in got) == list(range(2000))
    for run in (0, 1):
        want = sorted(r[2:] for r in got if r[0] == run)
        assert sorted(r[1:] for r in got if r[0] == run) == [(at, *r) for at, r in enumerate(want)]
    assert len(list((tmp_path / "runs" / "run=0").glob("part-*"))) > 1


def test_of_tied_customers_the_first_in_the_table_is_the_poorest(spark, small_pieces, tmp_path):
    rows = [(i * 7919 % 10007, f"S{i % 5}", float(i * 13 % 11 - 3)) for i in range(7000)]  # each least balance about 127 times, keys in no order
    rows[5] = (None, "S0", -99.0)  # no key: doesn't count, but the balance does
    rows += [(20001, "S1", None), (20002, None, 4.0), (20003, None, 4.0), (20004, "none", None)]
    con = duckdb.connect()
    con.execute("CREATE TABLE customer (c_custkey BIGINT, c_mktsegment VARCHAR, c_acctbal DOUBLE)")
    con.execute("INSERT INTO customer VALUES " + ", ".join("(" + ", ".join("NULL" if v is None else repr(v) for v in r) + ")" for r in rows))
    con.execute(f"COPY customer TO '{tmp_path}/customer.parquet' (ROW_GROUP_SIZE 2048)")
    got, want = both(spark, tmp_path, "s7_statistics", "customer")
    assert got == want
    first = {g: min((r[2], i) for i, r in enumerate(rows) if r[1] == g and None not in (r[0], r[2]))[1] for g in ("S0", "S1", "S2", "S3", "S4")}
    assert {r[0]: r[-1] for r in got if r[0] in first} == {g: rows[i][0] for g, i in first.items()}
