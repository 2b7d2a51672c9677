"""Generator, data source, basket files, SQL surface, streaming, registry."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from ruleparley.functions import sqlapi
from ruleparley.operators import ledger, sites
from ruleparley.operators.miner import mine
from ruleparley.sources import baskets, generator, tables
from ruleparley.plans import oracles, registry
from ruleparley.spec import Encoding, MiningSpec, Schedule, Threshold
from ruleparley.streaming import windows


def test_generator_is_seeded_and_whole(spark):
    rows = lambda seed: [(r["tid"], tuple(r["items"])) for r in generator.basket_db(spark, 500, seed=seed).orderBy("tid").collect()]
    one = rows(1)
    assert one == rows(1) != rows(2) and [t for t, _ in one] == list(range(500))
    assert all(list(i) == sorted(set(i)) for _, i in one) and 1 < sum(len(i) for _, i in one) / 500 < 12


def test_basket_source(spark):
    generator.register(spark)
    df = spark.read.format("basketgen").option("rows", 100).option("partitions", 3).load()
    assert df.count() == 100 and df.select("tid").distinct().count() == 100


def test_basket_files(spark, tmp_path):
    (tmp_path / "b.txt").write_text("b a a\n\nc\n")
    got = sorted(tuple(r["items"]) for r in tables.read_baskets(spark, str(tmp_path / "b.txt")).collect())
    assert got == [(), ("a", "b"), ("c",)]
    (tmp_path / "b.csv").write_text("tid,item\n1,x\n1,y\n2,x\n")
    assert {r["tid"]: r["items"] for r in tables.read_baskets(spark, str(tmp_path / "b.csv"), "csv").collect()} == {"1": ["x", "y"], "2": ["x"]}
    (tmp_path / "b.json").write_text('{"tid":"1","items":["q","p",null]}\n')
    assert tables.read_baskets(spark, str(tmp_path / "b.json"), "json").first()["items"] == ["p", "q"]


def test_sinks(spark, tmp_path):
    tx = spark.createDataFrame([("0", ["a", "b"]), ("1", ["a"])], "site string, items array<string>")
    tables.save_baskets(tx, str(tmp_path / "tx"))
    back = spark.read.parquet(str(tmp_path / "tx"))
    found = mine(back, MiningSpec(Threshold(1, 2)))
    tables.save_result(found, str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out/itemsets")).count() == 3


def test_sql_surface(spark):
    sqlapi.register(spark)
    assert spark.sql("SELECT shared_guess(5, 10, 40), private_guess(5, 10, 40, 3, 10), rating(5, 10, 8, 10)").first() == (20.0, 14.0, 3.0)
    assert spark.sql("SELECT contains_all(array('a','b'), array('a')), contains_all(array('a'), array('b'))").first() == (True, False)
    assert spark.sql("SELECT * FROM proper_subsets(array('b','a','c'))").count() == 6
    assert spark.sql("SELECT * FROM sublattice(array('a'), array('a','b','c'))").count() == 5
    spark.createDataFrame([(["a", "b"],), (["a"],), (["a", "b"],)], "items array<string>").createOrReplaceTempView("own")
    got = {tuple(r) for r in spark.sql("SELECT * FROM mine_site(TABLE(SELECT items FROM own) WITH SINGLE PARTITION, 1, 2)").collect()}
    assert got == {("a", 3), ("b", 2), ("a|b", 2)}


def test_windows_and_late_messages(spark, sf, tmp_path):
    events = tables.load(spark, sf, "events")
    for i, part in enumerate(events.randomSplit([1.0, 1.0, 1.0], 7)):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = windows.event_stream(spark, str(tmp_path / "in"))
    name = windows.windowed_counts(stream, late="3650 days").writeStream.outputMode("complete").format("memory").queryName("counts").trigger(availableNow=True).start()
    name.awaitTermination()
    assert spark.table("counts").exceptAll(windows.windowed_counts(events)).isEmpty() and spark.table("counts").count() == windows.windowed_counts(events).count()


def test_each_batch_is_mined_once(spark, sf, tmp_path):
    events = tables.load(spark, sf, "events")
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    spec = MiningSpec(Threshold(1, 2))
    windows.start(windows.event_stream(spark, str(tmp_path / "in")), spec, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination()
    each = windows.negotiate_batch(spec, str(tmp_path / "again"))
    closed = windows.windowed_baskets(events)
    each(closed, 0)
    each(closed, 0)
    assert spark.read.parquet(str(tmp_path / "again/itemsets")).count() == mine(closed.select("site", "items"), spec).itemsets.count()


def test_messages_in_any_order(spark, tmp_path):
    rows = [("a", "s1", 5, 10), ("a", "s2", 1, 10), ("a", "s1", 5, 10), ("b", "s1", 9, 10)]
    for i, r in enumerate(rows):
        spark.createDataFrame([r], "cand string, site string, x bigint, d bigint").coalesce(1).write.mode("append").parquet(str(tmp_path / "m"))
    stream = spark.readStream.schema("cand string, site string, x bigint, d bigint").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "m"))
    windows.message_state(stream, 1, 2).writeStream.outputMode("update").format("memory").queryName("board").trigger(availableNow=True).start().awaitTermination()
    last = {r["cand"]: (r["s"], r["d_g"], r["n_g"]) for r in spark.table("board").orderBy("d_g").collect()}
    assert last == {"a": (6, 20, 2), "b": (9, 10, 1)}


def test_placements(spark, sf):
    tx = baskets.order_ptype(spark, sf)
    assert sites.sizes(sites.skewed(tx)).count() == 65
    assert sites.sizes(sites.by_mod(tx, 8)).agg(F.sum("d")).first()[0] == tx.count()
    big = {r["site"]: r["d"] for r in sites.sizes(sites.skewed(tx)).collect()}
    assert abs(big.pop("64") / sum(big.values()) - 1) < 0.2


def test_buffers_and_utilisation(spark):
    tx = spark.createDataFrame([("0", ["a", "b"])] * 3 + [("1", ["a"])] * 3 + [("2", ["c"])] * 4, "site string, items array<string>")
    found = mine(tx, MiningSpec(Threshold(1, 4), schedule=Schedule(kind="buffered", buffer_bytes=12)))
    use = ledger.utilisation(found.ledger, Encoding(), 12).first()
    assert use["buffers"] >= 1 and 0 < use["utilisation"] <= 1
    assert ledger.bar_audit(found.ledger).count() >= 1


def test_every_query_has_a_callable_and_sql_names_a_query():
    known = __spark_entry__.queries()
    assert all(map(callable, known.values())) and set(__spark_entry__.oracle_sql()) <= set(known)


@pytest.mark.parametrize("name", ["baskets_order_attr_hash8", "site_sizes_order_ptype_nation"])
def test_queries_match_duckdb(spark, sf, name):
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    mine_ = __spark_entry__.queries()[name](spark, sf)
    want = con.sql(__spark_entry__.oracle_sql()[name])
    assert sorted(map(tuple, mine_.select(*want.columns).collect())) == sorted(want.fetchall())


def test_worked_example_negotiates_a_word_of_the_documents(spark, sf):
    """One word at four sites of which only some hold it often: rows as SQL has them, from the documents."""
    duckdb = pytest.importorskip("duckdb")
    for where in (sf, sf.replace("sf0.001", "sf0.01")):
        got = sorted(map(tuple, registry.worked_example(spark, where).collect()))
        con = duckdb.connect()
        con.execute(f"CREATE VIEW documents AS SELECT * FROM '{where}/documents.parquet'")
        assert got == sorted(con.execute(oracles.worked_example()).fetchall())
        assert {site for _, site, _ in got} <= {r[0] for r in con.execute("SELECT DISTINCT lang FROM documents").fetchall()}
    assert len(got) > 1
