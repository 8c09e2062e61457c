"""Registered queries against their DuckDB text on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry_points
from hyperrel.operators import extras, relational, workloads
from hyperrel.streaming import streams

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = {
    relational: [n for n in relational.Q if n.startswith(("op_join", "op_agg", "op_win", "fn_", "sql_"))],
    workloads: ["w01_extract_documents", "w02_extract_pages", "w03_extract_planted", "w04_pattern_precision", "w05_length_study", "w06_complex_np", "w08_top_patterns", "w11_tuple_card", "w16_pattern_ids_all", "w17_pld_ids_all", "w18_modifications", "w20_line_lengths", "w26_two_step_chain", "w27_incremental", "store_layouts", "stage_yield", "tradeoff", "pay_level_domains", "precision_filter"],
    extras: ["op_scan_csv", "op_scan_binary_archive", "udf_arrow_lemma", "udtf_np_parts", "sql_is_a", "op_sketch_hll"],
    streams: ["st_tumbling", "st_running_fr", "st_foreach_merge", "w28_stream_arrival"],
}


def canon(rows):
    def one(v):
        return round(v, 6) if isinstance(v, float) else v

    return sorted((tuple(str(one(float(v)) if isinstance(v, int) and not isinstance(v, bool) else one(v)) for v in r) for r in rows))


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("module,name", [(m, n) for m, ns in SAMPLE.items() for n in ns])
def test_equal_to_sql(spark, con, sf, module, name):
    df = module.queries()[name](spark, sf)
    columns = sorted(df.columns)
    rel = con.sql(module.oracle_sql()[name])
    assert sorted(rel.columns) == columns
    want = rel.project(", ".join(f'"{c}"' for c in columns)).fetchall()
    got = [tuple(r) for r in df.select(*columns).collect()]
    assert len(got) == len(want)
    assert canon(got) == canon(want)


def test_registry():
    q, o = entry_points.queries(), entry_points.oracle_sql()
    assert len(q) > 150 and set(o) <= set(q)


def test_entry(spark):
    assert entry_points.entry(spark).count() > 0


def test_statistics_over_the_whole_catalog(spark, tmp_path):
    texts = ["we saw towns such as dover and calais .", "oak, elm and other trees .", "animals including cats .", "a robin is a bird ."]
    rows = [(i, t, "en", f"s{i}", len(t)) for i, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    q, d = workloads.queries(), str(tmp_path)
    pairs = {("dover", "town"), ("calais", "town"), ("oak", "tree"), ("elm", "tree"), ("cat", "animal"), ("robin", "bird")}
    occ = q["w01_extract_documents"](spark, d).collect()
    assert {(r.t_head, r.h_head) for r in occ} == pairs
    assert {(r.t, r.h) for r in q["w09_top_pairs"](spark, d).collect()} == pairs
    assert sum(r.n for r in q["w08_top_patterns"](spark, d).collect()) == len(occ) and q["w08_top_patterns"](spark, d).count() >= 4
    assert {r.pld: r.n for r in q["w10_top_domains"](spark, d).collect()} == {"s0": 2, "s1": 2, "s2": 1, "s3": 1}
    assert [(r.fr, r.n) for r in q["w24_long_tail"](spark, d).collect()] == [(1, 6)]
    assert {r.metric: r.value for r in q["w07_table3"](spark, d).collect()}["tuples"] == 6
    assert {r.stage: r.n for r in q["stage_yield"](spark, d).collect()}["tuples"] == 6
