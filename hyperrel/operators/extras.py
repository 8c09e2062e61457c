"""Operators around files, user functions, sketches and the SQL surface."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperrel import aggregate, catalog, normalize, store, tagger
from hyperrel.functions import registry
from hyperrel.operators import oracle
from hyperrel.operators.relational import PT
from hyperrel.operators.workloads import planted_occ, planted_tuples, table, whole
from hyperrel.shared import folder
from hyperrel.sources import warc

DOC = "doc_id long, text string, lang string, source string, n_chars long"


def _round_trip(s: SparkSession, d: str, kind: str) -> DataFrame:
    path = folder(s, kind)
    docs = table(s, d, "documents")
    if kind == "json":
        docs.write.json(path)
        return s.read.schema(DOC).json(path).select("doc_id", "lang", F.md5("text").alias("digest"))
    if kind == "csv":
        # each string as x and its bytes in hex: the reader trims fields and takes an empty one for null
        texts = ("text", "lang", "source")
        docs.withColumns({c: F.concat(F.lit("x"), F.hex(F.encode(c, "utf-8"))) for c in texts}).write.option("sep", "\t").option("compression", "gzip").csv(path)
        back = s.read.schema(DOC).option("sep", "\t").csv(path).withColumns({c: F.unhex(F.substring(c, 2, 2**31 - 1)) for c in texts})
        return back.select("doc_id", F.decode("lang", "utf-8").alias("lang"), F.md5("text").alias("digest"))
    docs.select(F.to_json(F.struct("doc_id", "lang", "text")).alias("value")).write.text(path)
    return s.read.text(path).select(F.from_json("value", "doc_id long, lang string, text string").alias("v")).select("v.doc_id", "v.lang", F.md5("v.text").alias("digest"))


def op_scan_json(s, d):
    return _round_trip(s, d, "json")


def op_scan_csv(s, d):
    return _round_trip(s, d, "csv")


def op_scan_text(s, d):
    return _round_trip(s, d, "text")


def op_scan_binary_archive(s, d):
    """Pages written as web archives and read by splits of 64 KB."""
    path = folder(s, "warc")
    p = table(s, d, "pages").select(F.col("page_id").alias("doc_key"), "url", F.col("html").alias("body"))
    warc.write_warc(p.repartition(3), path)
    return warc.read_warc(s, path, 1 << 16).select(F.col("doc_key").alias("page_id"), "url", F.md5("body").alias("digest"))


def op_scan_partitioned(s, d):
    path = folder(s, "bylang")
    table(s, d, "documents").write.partitionBy("lang").parquet(path)
    return s.read.parquet(path).where("lang = 'fr'").select("doc_id", "n_chars")


def op_scan_bucketed(s, d):
    st = store.write(planted_occ(s, d), folder(s, "store"), buckets=8, grain="phrase")
    t = st.table("tuple")
    return t.where((F.col("bucket") == st.bucket("old rod")) & (F.col("t") == "old rod")).select("t", "h", "fr")


def op_sink_parquet(s, d):
    path = folder(s, "pq")
    t = planted_tuples(s, d)
    t.write.parquet(path)
    return s.read.parquet(path).select("t", "h", "fr", "pid", "pld")


def op_sink_jsonl(s, d):
    path = folder(s, "jsonl")
    planted_tuples(s, d).write.option("compression", "gzip").json(path)
    return s.read.schema(store.TUPLE_SCHEMA).json(path).select("t", "h", "fr", "pid", "pld")


def op_sink_tsv(s, d):
    path = folder(s, "tsv")
    store.to_tsv(planted_tuples(s, d), path)
    return store.from_tsv(s, path).select("t", "h", "fr", "pid", "pld")


def op_join_inner_broadcast(s, d):
    return whole(s, d).join(F.broadcast(catalog.patterns(s)), "pattern_id").groupBy("pattern_id", "family", "precision").agg(F.count(F.lit(1)).alias("n"))


def op_sketch_hll(s, d):
    x = table(s, d, "lineitem").agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("approx"), F.count_distinct("l_partkey").alias("exact"))
    return x.select("exact", (F.abs(F.col("approx") - F.col("exact")) <= 0.05 * F.col("exact")).alias("within"))


def op_sketch_theta(s, d):
    x = table(s, d, "lineitem").agg(F.theta_sketch_estimate(F.theta_intersection(F.theta_sketch_agg("l_partkey"), F.theta_sketch_agg("l_suppkey"))).alias("approx"))
    li = table(s, d, "lineitem")
    exact = li.select(F.col("l_partkey").alias("k")).intersect(li.select("l_suppkey")).agg(F.count(F.lit(1)).alias("exact"))
    return x.crossJoin(exact).select("exact", (F.abs(F.col("approx") - F.col("exact")) <= 0.2 * F.col("exact") + 2).alias("within"))


def op_sketch_approx_pct(s, d):
    x = table(s, d, "lineitem").agg(F.percentile_approx("l_quantity", 0.5, 1000).alias("a"), F.percentile("l_quantity", 0.5).alias("e"))
    return x.select((F.abs(F.col("a") - F.col("e")) <= 1).alias("within"))


def op_sketch_cms(s, d):
    """A count-min sketch as rows of counters: an estimate is never below the count, and rarely far above."""
    width, depth = 2000, 5
    keys = table(s, d, "lineitem").groupBy(F.col("l_partkey").alias("k")).agg(F.count(F.lit(1)).alias("n"))
    cells = keys.withColumn("row", F.explode(F.sequence(F.lit(0), F.lit(depth - 1)))).withColumn("cell", F.pmod(F.xxhash64("row", "k"), F.lit(width)))
    sketch = cells.groupBy("row", "cell").agg(F.sum("n").alias("c"))  # width x depth rows at most
    guess = cells.join(F.broadcast(sketch), ["row", "cell"]).groupBy("k").agg(F.max("n").alias("n"), F.min("c").alias("guess"))
    slack = keys.agg((F.sum("n") * (2.72 / width)).alias("slack"))
    x = guess.crossJoin(F.broadcast(slack)).agg(F.count(F.lit(1)).alias("keys"), F.count_if(F.col("guess") < F.col("n")).alias("below"), F.count_if(F.col("guess") > F.col("n") + F.col("slack")).alias("above"))
    return x.select("keys", "below", (F.col("above") <= 0.05 * F.col("keys")).alias("within"))


def _names(s, d):
    return table(s, d, "part").select("p_partkey", F.concat(F.split_part("p_name", F.lit(" "), F.lit(2)), F.lit("s")).alias("w"))


def udf_scalar(s, d):
    return _names(s, d).select("p_partkey", registry.lemma_udf("w").alias("lemma"))


def udf_arrow_lemma(s, d):
    return _names(s, d).select("p_partkey", registry.lemma_arrow("w").alias("lemma"))


def udf_native_lemma(s, d):
    return _names(s, d).select("p_partkey", normalize.lemma_word(F.col("w")).alias("lemma"))


def udf_iterator_tagger(s, d):
    return table(s, d, "part").select("p_partkey", registry.tag_iterator("p_name").alias("tags"))


def udf_native_tagger(s, d):
    return table(s, d, "part").select("p_partkey", tagger.tags(F.split("p_name", " ")).alias("tags"))


def udf_map_in_arrow(s, d):
    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("p_partkey"), pa.array([x.upper() for x in b.column("p_name").to_pylist()])], ["p_partkey", "name"])

    return table(s, d, "part").select("p_partkey", "p_name").mapInArrow(run, "p_partkey long, name string")


def udaf_noisy_or(s, d):
    link = planted_occ(s, d).select(normalize.phrase("t").alias("t"), normalize.phrase("h").alias("h"), "pattern_id").distinct()
    p = catalog.patterns(s).select("pattern_id", "precision")
    return link.join(F.broadcast(p), "pattern_id").groupBy("t", "h").agg(F.round(registry.noisy_or("precision"), 6).alias("confidence"))


def udaf_grouped_map(s, d):
    def report(pdf):
        return pdf.groupby("source", as_index=False).agg(n=("doc_id", "count"), longest=("n_chars", "max"))

    return table(s, d, "documents").select("source", "doc_id", "n_chars").groupBy("source").applyInPandas(report, "source string, n long, longest long")


def udtf_pattern_hits(s, d):
    registry.register(s)
    return s.sql("select p.p_partkey, h.pattern_id, h.left_ctx, h.right_ctx from {part} p, lateral pattern_hits(p.p_name || ' is a ' || lower(p.p_type) || ' item') h", part=table(s, d, "part"))


def udtf_np_parts(s, d):
    registry.register(s)
    return s.sql("select p.p_partkey, n.position, n.word, n.tag from {part} p, lateral np_parts(p.p_name) n", part=table(s, d, "part"))


def sql_hypernyms(s, d):
    registry.register(s, planted_tuples(s, d))
    return s.sql("select h, fr from hypernyms_of('red gear')")


def sql_hyponyms(s, d):
    registry.register(s, planted_tuples(s, d))
    return s.sql("select t, fr from hyponyms_of('promo item')")


def sql_is_a(s, d):
    registry.register(s, planted_tuples(s, d))
    return s.sql("select is_a('red gear', 'promo item') as yes, is_a('promo item', 'red gear') as no")


def op_agg_one_step(s, d):
    """The reference aggregation by distinct counts, equal to the two-step one."""
    occ = planted_occ(s, d)
    a, b = aggregate.tuples_simple(occ).select("t", "h", "fr", "pid", "pld"), aggregate.tuples(occ).select("t", "h", "fr", "pid", "pld")
    return a.exceptAll(b).union(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("differences"))


def op_nested_view(s, d):
    st = store.write(planted_occ(s, d), folder(s, "store"), buckets=4, grain="phrase")
    return store.nested(st).select("t", "h", F.size("patterns").cast("long").alias("pid"), F.size("domains").cast("long").alias("pld"))


def op_drill_down(s, d):
    from hyperrel import query

    st = store.write(planted_occ(s, d), folder(s, "store"), buckets=4, grain="phrase")
    return query.expand(st, query.where(st, t="red gear"), "plds").select("t", "pld", "n")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    names = [op_scan_json, op_scan_csv, op_scan_text, op_scan_binary_archive, op_scan_partitioned, op_scan_bucketed, op_sink_parquet, op_sink_jsonl, op_sink_tsv, op_join_inner_broadcast, op_sketch_hll, op_sketch_theta, op_sketch_approx_pct, op_sketch_cms, udf_scalar, udf_arrow_lemma, udf_native_lemma, udf_iterator_tagger, udf_native_tagger, udf_map_in_arrow, udaf_noisy_or, udaf_grouped_map, udtf_pattern_hits, udtf_np_parts, sql_hypernyms, sql_hyponyms, sql_is_a, op_agg_one_step, op_nested_view, op_drill_down]
    return {f.__name__: f for f in names}


def oracle_sql() -> dict[str, str]:
    digest = "select doc_id, lang, md5(text) as digest from documents"
    pt = f"with {PT} select t, h, fr, pid, pld from pt"
    lemma = "select p_partkey, string_split(p_name, ' ')[2] as lemma from part"
    prec = "case p_partkey % 63 " + " ".join(f"when {p.no} then {p.precision}" for p in catalog.all_patterns()) + " end"
    fams = " ".join(f"when '{p.id}' then '{p.family}'" for p in catalog.all_patterns())
    precs = " ".join(f"when '{p.id}' then {p.precision}::double" for p in catalog.all_patterns())
    return {
        "op_scan_json": digest, "op_scan_csv": digest, "op_scan_text": digest,
        "op_scan_binary_archive": "select page_id, url, md5(html) as digest from pages",
        "op_scan_partitioned": "select doc_id, n_chars from documents where lang = 'fr'",
        "op_scan_bucketed": f"with {PT} select t, h, fr from pt where t = 'old rod'",
        "op_sink_parquet": pt, "op_sink_jsonl": pt, "op_sink_tsv": pt,
        "op_join_inner_broadcast": "with " + oracle.occurrences() + f" select pattern_id, case pattern_id {fams} end as family, case pattern_id {precs} end as precision, count(*) as n from occ group by pattern_id",
        "op_sketch_hll": "select count(distinct l_partkey) as exact, true as within from lineitem",
        "op_sketch_theta": "select count(*) as exact, true as within from (select l_partkey from lineitem intersect select l_suppkey from lineitem) z",
        "op_sketch_approx_pct": "select true as within", "op_sketch_cms": "select count(distinct l_partkey) as keys, 0 as below, true as within from lineitem",
        "udf_scalar": lemma, "udf_arrow_lemma": lemma, "udf_native_lemma": lemma,
        "udf_iterator_tagger": "select p_partkey, 'JN' as tags from part", "udf_native_tagger": "select p_partkey, 'JN' as tags from part",
        "udf_map_in_arrow": "select p_partkey, upper(p_name) as name from part",
        "udaf_noisy_or": f"select p_name as t, lower(p_type) || ' item' as h, round(1 - exp(sum(ln(1 - pr))), 6) as confidence from (select distinct p_name, p_type, p_partkey % 63 as p, {prec} as pr from part) z group by 1, 2",
        "udaf_grouped_map": "select source, count(*) as n, max(n_chars) as longest from documents group by source",
        "udtf_pattern_hits": "select p_partkey, 'p8' as pattern_id, p_name as left_ctx, lower(p_type) || ' item' as right_ctx from part",
        "udtf_np_parts": "select p_partkey, (i - 1)::int as position, string_split(p_name, ' ')[i] as word, case i when 1 then 'J' else 'N' end as tag from part, unnest([1, 2]) as u(i)",
        "sql_hypernyms": f"with {PT} select h, fr from pt where t = 'red gear'",
        "sql_hyponyms": f"with {PT} select t, fr from pt where h = 'promo item'",
        "sql_is_a": f"with {PT} select exists(select 1 from pt where t = 'red gear' and h = 'promo item') as yes, false as no",
        "op_agg_one_step": "select 0 as differences",
        "op_nested_view": f"with {PT} select t, h, pid, pld from pt",
        "op_drill_down": "select p_name as t, replace(lower(p_brand), '#', '') || '.example.com' as pld, count(*) as n from (select distinct p_name, p_type, p_partkey % 63 as p, p_brand from part) z where p_name = 'red gear' group by 1, 2, p_type",
    }
