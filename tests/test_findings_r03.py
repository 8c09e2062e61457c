"""Rows and tables on which the findings of round 3 showed a query to fail, against the query's DuckDB text."""

import duckdb
import pytest

import __spark_entry__ as entry_points
from tests.test_queries import canon


@pytest.fixture
def equal_to_sql(spark, tmp_path):
    def check(name, **tables):
        con = duckdb.connect()
        for table, df in tables.items():
            df.write.parquet(f"{tmp_path}/{table}.parquet")
            con.sql(f"create view {table} as select * from '{tmp_path}/{table}.parquet/*.parquet'")
        df = entry_points.queries()[name](spark, str(tmp_path))
        columns = sorted(df.columns)
        want = con.sql(entry_points.oracle_sql()[name]).project(", ".join(f'"{c}"' for c in columns)).fetchall()
        got = [tuple(r) for r in df.select(*columns).collect()]
        assert canon(got) == canon(want)
        return got

    return check


def test_csv_keeps_empty_and_padded_strings(spark, equal_to_sql):
    rows = [(1, "", " en ", "a"), (2, None, None, None), (3, "x", "", ""), (4, "y", 'e"n', 's"q'), (5, "z", "a\tb", "c\nd"), (6, "w", "a\\", "\\b"), (7, "w", "\r\n", "b"), (None, "é𝄞", "\x00", "b"), (9, "x", "#x", "b"), (10, " ", "\ta", "b")]
    docs = spark.createDataFrame([(*r, len(r[1] or "")) for r in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert len(equal_to_sql("op_scan_csv", documents=docs)) == len(rows)


PART = "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double"


@pytest.mark.parametrize("brands,constant", [([["A"], ["B"]], True), ([["A"]], True), ([["A", "B"], ["C"]], False), ([], None)])
def test_correlation_with_a_constant(spark, equal_to_sql, brands, constant):
    rows = [(63 * len(brands) * k + i, f"red gear{i}", b, "PROMO", 1, 1.0) for i, own in enumerate(brands) for k, b in enumerate(own)]
    [(r, _, _)] = equal_to_sql("op_agg_stats", part=spark.createDataFrame(rows, PART))
    assert r is None if constant is None else (r != r) == constant


def test_second_level_finds_what_signatures_leave_out(spark, monkeypatch):
    """Border pairs of all sizes, with a first level that finds nothing at all."""
    from hyperrel.llm import ngram_join

    texts, want = [], set()
    for n in (1, 2, 9, 30, 120, 600, 2500):
        words = [f"w{n}x{i}" for i in range(n + 1)]
        low = next(m for m in range(1, n + 1) if m / n >= ngram_join.GAMMA - 1e-12)  # the first low of n 2-grams: just near
        want |= {(len(texts) + 1, len(texts))}
        texts += [" ".join(words), " ".join(words[: low + 1])]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)] + [(len(texts), None)], "doc_id long, text string")
    monkeypatch.setattr(ngram_join, "signature_blocks", lambda docs, *_: docs.where("false").selectExpr("0 as bucket", "cast(text as binary) as sigs", "cast(text as binary) as idx", "cast(text as binary) as sets"))
    for few in (ngram_join.BROADCAST_SETS, -1):
        monkeypatch.setattr(ngram_join, "BROADCAST_SETS", few)
        assert {(r.doc_id, r.keep_id) for r in ngram_join.near_documents(docs).collect()} == want


EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def made_events(spark, n, users):
    kinds = "element_at(array('view', 'click', 'signup'), cast(1 + id % 3 as int))"
    return spark.range(n).selectExpr("id as event_id", "timestamp_ntz'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, 0, cast(id div 7 as int)) as ts", f"id % {users} as user_id", f"{kinds} as event_type", "1.0D as value", "'{}' as props")


@pytest.mark.parametrize("name", ["st_session", "st_running_fr", "st_stream_stream_join"])
@pytest.mark.parametrize("n", [0, 2000])
def test_streams_write_files_not_driver_memory(spark, equal_to_sql, name, n):
    before = {t.name for t in spark.catalog.listTables()}
    rows = equal_to_sql(name, events=made_events(spark, n, 19))
    assert bool(rows) == bool(n) and {t.name for t in spark.catalog.listTables()} == before  # a memory sink leaves its table


def test_arriving_documents_are_extracted_once(spark, equal_to_sql, monkeypatch):
    from hyperrel.streaming import streams

    seen, run = [], streams.pipeline.occurrences
    monkeypatch.setattr(streams.pipeline, "occurrences", lambda pages, o: (seen.extend(r.doc_key for r in pages.select("doc_key").collect()), run(pages, o))[1])
    docs = spark.createDataFrame([(7 * i, "a robin is a bird . oak, elm and other trees .", "en", "s", 1) for i in range(5)], "doc_id long, text string, lang string, source string, n_chars long")
    assert equal_to_sql("w28_stream_arrival", documents=docs, events=made_events(spark, 300, 19))
    assert sorted(seen) == [0, 7, 14, 21, 28]


def test_engines_run_once_each(spark, equal_to_sql):
    docs = spark.createDataFrame([(1, "a robin is a bird . towns such as dover .", "en", "s", 1)], "doc_id long, text string, lang string, source string, n_chars long")
    assert len(equal_to_sql("engines_agree", documents=docs)) == 3
    plan = entry_points.queries()["engines_agree"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("MapInArrow") == 1
