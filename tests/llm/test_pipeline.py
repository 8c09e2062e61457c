"""The pipeline over the smallest tables: against its SQL and a plain Python packer, its order, and awkward rows."""

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from hyperrel.llm import oracles, packing, queries, tokens

BATCH, LONGEST = 16384, 2048


def by_hand(docs):
    """(doc_id, piece_no, start, length, batch_no) of (doc_id, text) in training order."""
    enc, met, out = tokens.encoder(), {}, []
    for doc_id, text in docs:
        n, at = len(enc.encode_ordinary(text)), 0
        for no in range(n // LONGEST + bin(n % LONGEST).count("1")):
            length = LONGEST if n - at >= LONGEST else 1 << ((n - at).bit_length() - 1)
            out.append((doc_id, no, at, length, met.get(length, 0) // (BATCH // length)))
            met[length] = met.get(length, 0) + 1
            at += length
    return sorted(out)


@pytest.fixture(scope="module")
def mixed(sf):
    con = duckdb.connect()
    con.sql(f"create view documents as select * from '{sf}/documents.parquet'")
    return con.sql(f"select doc_id, text, lang, source, n_chars, rank from ({oracles.MIXED}) z order by rank").fetchall()


def test_stages_against_sql_and_brute_force(spark, sf, mixed):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "near_duplicates", "mix_sources", "pack_sequences"]
    got = queries.pipeline_mixed(spark, sf)
    assert sorted(tuple(r) for r in got.select("doc_id", "text", "lang", "source", "n_chars", "rank").collect()) == sorted(mixed)
    assert sorted(tuple(r) for r in corpus_pipeline.run(spark, sf).collect()) == by_hand([r[:2] for r in mixed])
    kept = corpus_pipeline.quality_rules(spark, docs, sf)
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()


def test_packing_follows_the_order_of_the_files(spark, sf, tmp_path, mixed):
    docs = spark.createDataFrame([r[:5] for r in mixed], "doc_id long, text string, lang string, source string, n_chars long")
    back = docs.repartition(7, "doc_id").orderBy(F.desc("doc_id"))
    back.write.parquet(f"{tmp_path}/sorted")
    got = corpus_pipeline.pack_sequences(spark, spark.read.parquet(f"{tmp_path}/sorted"), sf).collect()
    assert sorted(tuple(r) for r in got) == by_hand(sorted((r[:2] for r in mixed), reverse=True)) != by_hand([r[:2] for r in mixed])
    rows = packing.row_order(docs.coalesce(1), "k").orderBy("k").collect()
    assert [r.doc_id for r in rows] == [r[0] for r in mixed]


def test_run_on_awkward_rows(spark, tmp_path):
    clean = "the river runs past the old mill and the children play on its bank until the evening comes"
    rows = [(1, None, "en", "a"), (2, "", "en", "a"), (None, "a walk through the gardens of the city takes an hour or two in spring", "en", "a"), (3, clean, None, None), (4, clean, "en", "b"), (4, clean, "en", "b"), (5, "long words of many kinds stand here " * 20000 + "and end", "en", "b")]
    df = spark.createDataFrame([(*r, 0, i, "x") for i, r in enumerate(rows)], "doc_id long, text string, lang string, source string, n_chars long, bucket long, order_key string")
    df.write.parquet(f"{tmp_path}/documents.parquet")
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {r.doc_id for r in got} >= {None, 3} and not {r.doc_id for r in got} & {1, 2, 4}
    assert sum(r.length for r in got if r.doc_id == 3) == len(tokens.encoder().encode_ordinary(clean))
    df.limit(0).write.parquet(f"{tmp_path}/none/documents.parquet")
    assert corpus_pipeline.run(spark, f"{tmp_path}/none").count() == 0
