"""The experiment workloads on the given tables, with their DuckDB text."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hyperrel import aggregate, catalog, filters, match, normalize, pipeline, planted, quality, query, stats, store, text
from hyperrel.operators import oracle
from hyperrel.operators.relational import PL, PT
from hyperrel.shared import folder, saved

OCC = ["doc_key", "pld", "sent_no", "pattern_id", "hit_no", "item_no", *normalize.PHRASE]


def table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def documents(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").select(F.col("doc_id").alias("doc_key"), F.coalesce("source", F.lit("")).alias("pld"), F.col("text").alias("body"))


def pages(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "pages")
    return p.select(F.col("page_id").alias("doc_key"), text.pay_level_domain(F.col("url"), private_suffixes=text.PRIVATE).alias("pld"), text.visible_text(F.col("html")).alias("body"))


def whole(spark: SparkSession, d: str, **changes) -> DataFrame:
    """Occurrences of the whole catalog over all documents."""
    return pipeline.occurrences(documents(spark, d), pipeline.options(**changes))


def planted_occ(spark: SparkSession, d: str, variant: str = "plain", **changes) -> DataFrame:
    return pipeline.occurrences(planted.planted(table(spark, d, "part"), variant).select("doc_key", "pld", "body"), pipeline.options(**changes))


def planted_tuples(spark: SparkSession, d: str) -> DataFrame:
    return aggregate.tuples(planted_occ(spark, d), "phrase")


def w01_extract_documents(s, d):
    return whole(s, d).select(*OCC)


def w01_all_patterns(s, d):
    return whole(s, d).groupBy("pattern_id").agg(F.count(F.lit(1)).alias("n"))


def w01_conversations(s, d):
    c = table(s, d, "conversations").select(F.xxhash64("conv_id", "turn").alias("doc_key"), F.col("role").alias("pld"), F.col("text").alias("body"))
    return aggregate.tuples(pipeline.occurrences(c)).drop("pattern_mask", "tuple_id")


def w02_extract_pages(s, d):
    return aggregate.tuples(pipeline.occurrences(pages(s, d))).drop("pattern_mask", "tuple_id")


def w03_extract_planted(s, d):
    return planted_tuples(s, d).select("t", "h", "fr", "pid", "pld")


def w03_planted_heads(s, d):
    return aggregate.tuples(planted_occ(s, d)).select("t", "h", "fr", "pid", "pld")


def w03_planted_lists(s, d):
    occ = planted_occ(s, d, "lists", dedup="none")
    return occ.groupBy("pattern_id").agg(F.count_distinct("doc_key").cast("long").alias("docs"), F.count_distinct("doc_key", "item_no").cast("long").alias("items"))


def w04_pattern_precision(s, d):
    """A page for each order line, a sample of 1 % of them, 100 judged a pattern at most; one page in ten is wrong."""
    line, part = table(s, d, "lineitem"), table(s, d, "part")
    p = line.groupBy((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("key")).agg(F.min("l_partkey").alias("l_partkey")).where(quality.sampled("key", 0.01))
    p = p.join(part, p["l_partkey"] == part["p_partkey"]).select(F.col("key").alias("p_partkey"), "p_name", "p_type", "p_brand")
    occ = pipeline.occurrences(planted.planted(p, "decoys").select("doc_key", "pld", "body"), pipeline.options(dedup="none"))
    truth = p.where("p_partkey % 10 <> 0").select(F.col("p_partkey").alias("doc_key"), F.col("p_name").alias("x"), F.concat(F.lower("p_type"), F.lit(" item")).alias("y"))
    judged = occ.join(truth, "doc_key", "left").withColumn("right", F.coalesce((normalize.phrase("t") == F.col("x")) & (normalize.phrase("h") == F.col("y")), F.lit(False)))
    return quality.estimate_precision(judged, fraction=1.0)


def w04_kept_patterns(s, d):
    """What is left of the catalog without the patterns of low estimated precision."""
    return catalog.exclude(catalog.patterns(s), w04_pattern_precision(s, d), 0.9).select("pattern_id", "family")


def w05_length_histogram(s, d):
    return quality.length_histogram(planted.planted(table(s, d, "part"), "long").select("doc_key", "pld", "body"))


def w05_length_study(s, d):
    """100 tuples on either side of the limit; of the long ones few are right (every 25th page)."""
    occ = planted_occ(s, d, "long", dedup="none", max_entity_chars=None)
    size = F.length(normalize.phrase("t"))
    return quality.length_study(occ.withColumn("right", (size <= 50) | (F.col("doc_key") % 25 == 3)))


def w06_complex_np(s, d):
    part = table(s, d, "part")
    truth = part.select(F.col("p_partkey").alias("doc_key"), F.lit("item").alias("h_head"))
    return quality.complex_np_study(planted.planted(part, "complex").select("doc_key", "pld", "body"), truth)


def w07_table3(s, d):
    return stats.table3(aggregate.tuples(whole(s, d)))


def w07_table3_sketch(s, d):
    """The sketched figures within 5 % of the exact ones, and 20 % for the overlap of two sketches."""
    t = aggregate.tuples(whole(s, d))
    both = stats.table3(t).join(stats.table3(t, exact=False).toDF("metric", "approx"), "metric")
    slack = F.when(F.col("metric") == "both_roles", 0.2).otherwise(0.05)
    return both.select("metric", "value", (F.abs(F.col("approx") - F.col("value")) <= slack * F.col("value") + 2).alias("within"))


def w08_top_patterns(s, d):
    return stats.top_families(whole(s, d), 10)


def w09_top_pairs(s, d):
    return stats.top_pairs(aggregate.tuples(whole(s, d)), 1000)


def w09_surrogate_pairs(s, d):
    return stats.top_pairs(surrogate(s, d), 1000)


def w10_top_domains(s, d):
    return stats.top_domains(whole(s, d), 15)


def w10_page_domains(s, d):
    return pages(s, d).groupBy("pld").agg(F.count(F.lit(1)).alias("pages"))


def w11_tuple_card(s, d):
    one = lambda c: F.array_join(F.array_sort(F.collect_set(c)), "|")
    return aggregate.keyed(planted_occ(s, d), "phrase").groupBy("t", "h").agg(one("pattern_id").alias("patterns"), one("pld").alias("domains"), one("sentence").alias("sentences"), F.count(F.lit(1)).alias("fr"))


def _store(s, d) -> store.Store:
    return store.write(planted_occ(s, d), folder(s, "store"), buckets=8, grain="phrase")


def w12_by_hyponym(s, d):
    return query.where(_store(s, d), t="Red Gears").select("t", "h", "fr", "pid", "pld")


def w13_by_hypernym(s, d):
    return query.where(_store(s, d), h="promo item").select("t", "h", "fr", "pid", "pld")


def w14_pair(s, d):
    return query.is_a(_store(s, d), "red gear", "promo item").select("t", "h", "fr", "pid", "pld")


def w15_thresholds(s, d):
    return query.where(_store(s, d), min_fr=2, max_fr=40, min_pid=2, min_pld=2).select("t", "h", "fr", "pid", "pld")


def w16_pattern_ids_all(s, d):
    return query.where(_store(s, d), pattern_ids=["p1", "p8"]).select("t", "h")


def w17_pld_ids_all(s, d):
    return query.where(_store(s, d), pld_ids=["brand1.example.com", "brand2.example.com"]).select("t", "h")


def all_tuples(s, d):
    return query.all_tuples(_store(s, d)).select("t", "h", "fr", "pid", "pld")


def w18_modifications(s, d):
    """From the store by heads: each modification with its counts, patterns and domains."""
    st = store.write(planted_occ(s, d), folder(s, "store"), buckets=8)
    return store.modification_view(st).select("t", "h", "t_pre", "h_pre", "fr", "pid", "pld", F.array_join("patterns", "|").alias("patterns"), F.array_join("domains", "|").alias("domains"), F.size("documents").alias("documents"))


def store_layouts(s, d):
    """Rows that each query finds in each layout of the store."""
    at = store.write_layouts(planted_tuples(s, d), folder(s, "layouts"))
    parts = [df.agg(F.lit(k).alias("layout"), F.lit(q).alias("query"), F.count(F.lit(1)).alias("n")) for k in store.LAYOUTS for q, df in store.layout_queries(store.read_layout(s, k, at[k]), k, "red gear", "promo item", ["p1", "p8"]).items()]
    return stats.union(parts)


def store_layout_costs(s, d):
    """(layout, query, files, bytes, seconds): what the plan of each query reads, and its time."""
    at = store.write_layouts(planted_tuples(s, d), folder(s, "layouts"))
    rows = []
    for k in store.LAYOUTS:
        for q, df in store.layout_queries(store.read_layout(s, k, at[k]), k, "red gear", "promo item", ["p1", "p8"]).items():
            began = time.time()
            df.write.format("noop").mode("overwrite").save()
            seconds = round(time.time() - began, 3)
            read = df.select(F.input_file_name().alias("f")).distinct().count()
            rows.append((k, q, read, float(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())), seconds))
    return s.createDataFrame(rows, "layout string, query string, files long, bytes double, seconds double")


def w19_dedup_effect(s, d):
    docs = documents(s, d)
    sent = text.sentences(docs)
    out = [
        docs.agg(F.lit("pages").alias("stage"), F.count(F.lit(1)).alias("n")),
        filters.dedup_pages(docs).agg(F.lit("pages_once"), F.count(F.lit(1))),
        sent.agg(F.lit("sentences"), F.count(F.lit(1))),
        filters.dedup_sentences(sent, "pld").agg(F.lit("sentences_domain"), F.count(F.lit(1))),
        filters.dedup_sentences(sent, "global").agg(F.lit("sentences_global"), F.count(F.lit(1))),
        whole(s, d, dedup="none").agg(F.lit("occurrences"), F.count(F.lit(1))),
        whole(s, d).agg(F.lit("occurrences_once"), F.count(F.lit(1))),
    ]
    return stats.union(out)


def w20_line_lengths(s, d):
    return stats.line_lengths(documents(s, d))


def w21_throughput(s, d):
    return stats.throughput(s, d)


def w22_tsv_roundtrip(s, d):
    t = planted_tuples(s, d)
    path = folder(s, "tsv")
    store.to_tsv(t, path)
    back = store.from_tsv(s, path)
    lost, new = t.exceptAll(back), back.exceptAll(t)
    return lost.agg(F.count(F.lit(1)).alias("lost")).crossJoin(new.agg(F.count(F.lit(1)).alias("new")))


def w23_kg_coverage(s, d):
    kg = table(s, d, "part").where("p_size > 25").select(F.col("p_name").alias("term")).union(table(s, d, "nation").select("n_name"))
    return stats.coverage_vs(planted_tuples(s, d), kg)


def w24_long_tail(s, d):
    return stats.histogram(aggregate.tuples(whole(s, d)))


def w25_column_typing(s, d):
    tup = planted_tuples(s, d)
    best = tup.select("t", "h", "fr", F.row_number().over(Window.partitionBy("t").orderBy(F.desc("fr"), "h")).alias("rn")).where("rn = 1")
    return table(s, d, "part").select(F.col("p_name").alias("t")).distinct().join(best.select("t", "h"), "t")


def w26_two_step_chain(s, d):
    """Hyponym, hypernym and the hypernym's own hypernyms: the relations joined with themselves."""
    t = aggregate.tuples(whole(s, d)).select("t", "h")
    return t.join(t.toDF("h", "top"), "h").select("t", F.col("h").alias("mid"), "top")


def w27_incremental(s, d):
    """Two releases in stores of their own, merged, against one run over both: differences in tuples and modifications."""
    o = pipeline.options(dedup="none")
    docs = documents(s, d)
    parts = [store.write(pipeline.occurrences(docs.where(f"doc_key % 2 = {k}"), o), folder(s, f"release{k}"), buckets=4) for k in (0, 1)]
    one = store.write(pipeline.occurrences(docs, o), folder(s, "all"), buckets=4)
    both = store.merge_stores(*parts, folder(s, "merged"))
    out = []
    for name in ("tuple", "modification", "tuple_pld", "tuple_pattern"):
        a, b = both.table(name), one.table(name)
        out.append(a.exceptAll(b.select(*a.columns)).union(b.select(*a.columns).exceptAll(a)).agg(F.lit(name).alias("table"), F.count(F.lit(1)).alias("differences")).crossJoin(b.agg(F.count(F.lit(1)).alias("rows"))))
    return stats.union(out)


def surrogate(s, d):
    li, o, c = table(s, d, "lineitem"), table(s, d, "orders"), table(s, d, "customer")
    occ = li.join(o, li["l_orderkey"] == o["o_orderkey"]).join(c, o["o_custkey"] == c["c_custkey"])
    link = occ.groupBy(F.col("l_partkey").alias("t"), F.col("l_suppkey").alias("h"), F.col("l_linenumber").alias("pattern_no"), F.col("c_nationkey").alias("pld")).agg(F.count(F.lit(1)).alias("n"))
    return aggregate.roll_up(link, "t", "h").drop("pattern_mask")


def w29_surrogate_pipeline(s, d):
    return surrogate(s, d)


def ablations(s, d):
    return stats.ablate(documents(s, d))


def ablations_planted(s, d):
    """On the corpus with decoys, against the truth: what each variant gains and loses."""
    part = table(s, d, "part")
    truth = planted.truth(part.where("p_partkey % 10 <> 0")).select("t", "h")
    keep = {k: v for k, v in stats.VARIANTS.items() if k not in ("adjacent_words", "raw", "no_normalisation", "whole_lines", "split_long_lines", "replica_pages_out")}
    return stats.ablate(planted.planted(part, "decoys").select("doc_key", "pld", "body"), keep, truth, "phrase")


def engines_agree(s, d):
    """Each engine runs once over sentences that are made once; rows are counted by engine, and the counts compared."""
    sent, ids = saved(filters.dedup_sentences(text.sentences(documents(s, d))), "sentences"), catalog.all_patterns()
    engines = ("alternation", "cue_split", "nested_loop", "arrow")
    found = [match.find(sent, ids, e).withColumn("engine", F.lit(e)) for e in engines]
    columns = [c for c in found[0].columns if c != "engine"]
    rows = stats.union(found).groupBy(*columns).agg(*[F.count_if(F.col("engine") == e).alias(f"n_{e}") for e in engines])
    apart = rows.agg(*[F.coalesce(F.sum(F.abs(F.col(f"n_{e}") - F.col("n_alternation"))), F.lit(0)).alias(e) for e in engines[1:]])
    return apart.select(F.inline(F.array(*[F.struct(F.lit(e).alias("engine"), F.col(e).alias("differences")) for e in engines[1:]])))


def two_phase(s, d):
    o = pipeline.options()
    a, b = pipeline.run(documents(s, d), o), pipeline.two_phase(documents(s, d), folder(s, "two"), o)
    return a.exceptAll(b).union(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("differences"))


def precision_filter(s, d):
    return query.precision_filter(planted_tuples(s, d), min_pid=2, expected_precision=0.7).select("t", "h", "confidence")


def tradeoff(s, d):
    """Client thresholds on the corpus with decoys."""
    t = aggregate.tuples(planted_occ(s, d, "decoys"), "phrase")
    return quality.tradeoff(t, planted.truth(table(s, d, "part")).select("t", "h"))


def recall(s, d):
    """The true pairs of all pages that the corpus with decoys still states."""
    return quality.recall(aggregate.tuples(planted_occ(s, d, "decoys"), "phrase"), planted.truth(table(s, d, "part")))


def stage_yield(s, d):
    return stats.stage_yield(documents(s, d), pipeline.options())


def pattern_catalog(s, d):
    return catalog.patterns(s).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("precision"), 3).alias("mean"), F.count_if(F.col("precision") >= 0.2).alias("ge20"), F.count_if(F.col("precision") >= 0.5).alias("ge50"), F.min("precision").alias("low"), F.max("precision").alias("high"))


def pay_level_domains(s, d):
    return table(s, d, "pages").select("page_id", text.pay_level_domain(F.col("url")).alias("icann"), text.pay_level_domain(F.col("url"), private_suffixes=text.PRIVATE).alias("private"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    names = [w01_extract_documents, w01_all_patterns, w01_conversations, w02_extract_pages, w03_extract_planted, w03_planted_heads, w03_planted_lists, w04_pattern_precision, w04_kept_patterns, w05_length_histogram, w05_length_study, w06_complex_np, w07_table3, w07_table3_sketch, w08_top_patterns, w09_top_pairs, w09_surrogate_pairs, w10_top_domains, w10_page_domains, w11_tuple_card, all_tuples, w12_by_hyponym, w13_by_hypernym, w14_pair, w15_thresholds, w16_pattern_ids_all, w17_pld_ids_all, w18_modifications, store_layouts, store_layout_costs, w19_dedup_effect, w20_line_lengths, w21_throughput, w22_tsv_roundtrip, w23_kg_coverage, w24_long_tail, w25_column_typing, w26_two_step_chain, w27_incremental, w29_surrogate_pipeline, ablations, ablations_planted, engines_agree, two_phase, precision_filter, tradeoff, recall, stage_yield, pattern_catalog, pay_level_domains]
    return {f.__name__: f for f in names}


def oracle_sql() -> dict[str, str]:
    tup = "with " + oracle.tuples()
    occ = "with " + oracle.occurrences()
    distinct = f"with {PL}, pd as (select distinct x, y, p, pld from pl)"
    pt = f"with {PT}"
    domain = "replace(lower({}), '#', '') || '.example.com'"
    listed = [p.no for p in catalog.all_patterns() if p.listed]
    ids = {p.no: p.id for p in catalog.all_patterns()}
    names = "case p " + " ".join(f"when {k} then '{v}'" for k, v in ids.items()) + " end"
    prec = "case p " + " ".join(f"when {p.no} then {p.precision}" for p in catalog.all_patterns()) + " end"
    table3 = """select 'patterns' as metric, (select count(distinct pattern_no) from occ)::double as value union all select 'tuples', count(*) from tup union all select 'hyponyms', count(distinct t) from tup union all select 'hypernyms', count(distinct h) from tup
 union all select 'both_roles', count(*) from (select t from tup intersect select h from tup) z union all select 'mean_pid', round(avg(pid), 6) from tup union all select 'mean_pld', round(avg(pld), 6) from tup union all select 'mean_fr', round(avg(fr), 6) from tup union all select 'max_pid', max(pid) from tup"""
    families = "case pattern_id " + " ".join(f"when '{p.id}' then '{p.family}'" for p in catalog.all_patterns()) + " end"
    wrong = f"case when p_partkey % 10 = 0 then '{planted.WRONG}' else lower(p_type) || ' item' end"
    decoy = f"dc as (select p_name as t, {wrong} as h, p_partkey % 63 as p, p_brand as pld from part), pd as (select distinct * from dc), pt as (select t, h, count(*) as fr, count(distinct p) as pid, count(distinct pld) as pld from pd group by t, h), tr as (select distinct p_name as t, lower(p_type) || ' item' as h from part)"
    figures = "count(*) as tuples, round(avg(fr), 6) as mean_fr"
    card = "with " + oracle.occurrences(pages=planted.sql()) + ", j as (select o.*, sentence, " + ", ".join(f"array_to_string(list_filter([{x}_pre, {x}_head, {x}_post], lambda v: v <> ''), ' ') as {x}" for x in "th") + " from occ o join sn using (doc_key, sent_no)) select t, h, " + ", ".join(f"array_to_string(list_sort(list(distinct {c})), '|') as {n}" for c, n in (("pattern_id", "patterns"), ("j.pld", "domains"), ("sentence", "sentences"))) + ", count(*) as fr from j group by t, h"
    visible = "coalesce(html, '')"
    for gone in ("<!--.*?-->", "<script.*?</script>", "<style.*?</style>"):
        visible = f"regexp_replace({visible}, '(?is){gone}', ' ', 'g')"
    visible = f"regexp_replace(regexp_replace({visible}, '(?i)</?(p|br|li|ul|ol|h[1-6]|div|article|tr|td|title|nav|footer)( [^<>]*)?/?>', chr(10), 'g'), '<[^<>]*>', '', 'g')"
    for name, c in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "''"), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        visible = f"replace({visible}, '{name}', '{c}')"
    visible = f"trim(regexp_replace(regexp_replace({visible}, '[ \\t\\r]+', ' ', 'g'), '( ?\\n ?)+', chr(10), 'g'), ' ' || chr(10))"
    html = f"select page_id as doc_key, coalesce(regexp_extract(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1), '([^.]+[.]example[.](?:com|net|org))$', 1), '') as pld, {visible} as body from pages"
    talk = "select conv_id * 1000000 + turn as doc_key, coalesce(role, '') as pld, text as body from conversations"
    switches = {"no_dedup": dict(sentence_dedup=False, domain_dedup=False), "no_domain_dedup": dict(domain_dedup=False), "no_sentence_dedup": dict(sentence_dedup=False), "no_normalisation": dict(steps=False), "no_lemma": dict(lemma=False), "no_length_limit": dict(max_entity_chars=None), "last_noun": dict(policy="last"), "adjacent_words": dict(phrases="adjacent"), "whole_lines": dict(mode="off"), "split_long_lines": dict(mode="long_only"), "replica_pages_out": dict(pages=oracle.ONCE), "raw": dict(sentence_dedup=False, domain_dedup=False, steps=False, max_entity_chars=None)}
    one = lambda name, z, cond="true": f"select '{name}' as variant, coalesce(sum(fr), 0)::bigint as occurrences, {figures} from (select t_head, h_head, count(*) as fr from {z}occ where {cond} group by 1, 2) a"
    among = lambda k: "pattern_id in (" + ", ".join(f"'{i}'" for i in stats.VARIANTS[k]["ids"]) + ")"
    subsets = ("copula_only", "frequent_families", "precise_half")
    ablated = "with " + ",\n".join(oracle.occurrences(z=f"v{k}_", **kw) for k, kw in enumerate([{}, *switches.values()])) + " " + " union all ".join([one("full", "v0_"), *(one(n, f"v{k + 1}_") for k, n in enumerate(switches)), *(one(n, "v0_", among(n)) for n in subsets)])
    numbers = lambda k: ", ".join(str(p.no) for p in catalog.all_patterns() if p.id in stats.VARIANTS[k]["ids"])
    true_ = "(select count(*) from (select distinct p_name, p_type from part where p_partkey % 10 <> 0) z)"
    right = "(t, h) in (select p_name, lower(p_type) || ' item' from part where p_partkey % 10 <> 0)"
    scored = lambda name, src, cond="true": f"select '{name}' as variant, coalesce(sum(fr), 0)::bigint as occurrences, count(*) as tuples, round(avg(fr), 6) as mean_fr, count(*) filter (where {right}) as right, round(count(*) filter (where {right}) / count(*), 6) as precision, round(count(*) filter (where {right}) / {true_}, 6) as recall from (select t, h, count(*) as fr from {src} where {cond} group by t, h) a"
    layouts = " union all ".join(f"select '{k}' as layout, '{q}' as query, count(*) as n from {src}" for k in store.LAYOUTS for q, src in (("by_hyponym", "pt where t = 'red gear'"), ("by_hypernym", "pt where h = 'promo item'"), ("thresholds", "pt where fr >= 2 and pid >= 2 and pld >= 2"), ("contains_all", "(select x, y from pd where p in (0, 7) group by x, y having count(distinct p) = 2) z"), ("scan", "pt")))
    cue = f"regexp_matches(' ' || trim(regexp_replace(regexp_replace(lower(sentence), '([,;:()\"!?])', ' \\1 ', 'g'), ' +', ' ', 'g'), ' ') || '  ', '{match.prefilter(catalog.all_patterns())}')"
    key = "(l_orderkey * 8 + l_linenumber)"
    out = {
        "w01_extract_documents": occ + " select " + ", ".join(OCC) + " from occ",
        "w03_extract_planted": pt + " select * from pt",
        "w03_planted_heads": f"{distinct} select string_split(x, ' ')[-1] as t, 'item' as h, count(*) as fr, count(distinct p) as pid, count(distinct pld) as pld from pd group by 1",
        "w03_planted_lists": f"select pattern_id, count(*) as docs, 3 * count(*) as items from (select case p_partkey % {len(listed)} " + " ".join(f"when {k} then '{ids[n]}'" for k, n in enumerate(listed)) + " end as pattern_id from part where p_partkey + 2 <= (select max(p_partkey) from part)) z group by pattern_id",
        "w01_all_patterns": occ + " select pattern_id, count(*) as n from occ group by pattern_id",
        "w01_conversations": "with " + oracle.tuples(pages=talk) + " select * from tup",
        "w02_extract_pages": "with " + oracle.tuples(pages=html) + " select * from tup",
        "w07_table3": tup + " " + table3,
        "w07_table3_sketch": tup + f" select metric, value, true as within from ({table3}) z",
        "w08_top_patterns": occ + f" select {families} as family, count(*) as n, round(count(*) / sum(count(*)) over (), 6) as share from occ group by 1 order by n desc, family limit 10",
        "w09_surrogate_pairs": "select l_partkey as t, l_suppkey as h, count(*) as fr from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey group by 1, 2 order by fr desc, t, h limit 1000",
        "w09_top_pairs": tup + " select t, h, fr from tup order by fr desc, t, h limit 1000",
        "w10_top_domains": occ + " select pld, count(*) as n from (select distinct t_head, h_head, pld from occ) z group by pld order by n desc, pld limit 15",
        "w10_page_domains": "select coalesce(regexp_extract(h, '([^.]+[.]example[.](?:com|net|org))$', 1), '') as pld, count(*) as pages from (select regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as h from pages) z group by 1",
        "w11_tuple_card": card,
        "all_tuples": pt + " select * from pt",
        "store_layouts": f"{distinct}, pt as (select x as t, y as h, count(*) as fr, count(distinct p) as pid, count(distinct pld) as pld from pd group by x, y) " + layouts,
        "w12_by_hyponym": pt + " select * from pt where t = 'red gear'",
        "w13_by_hypernym": pt + " select * from pt where h = 'promo item'",
        "w14_pair": pt + " select * from pt where t = 'red gear' and h = 'promo item'",
        "w15_thresholds": pt + " select * from pt where fr between 2 and 40 and pid >= 2 and pld >= 2",
        "w16_pattern_ids_all": f"{distinct} select x as t, y as h from pd where p in (0, 7) group by x, y having count(distinct p) = 2",
        "w17_pld_ids_all": f"{distinct} select x as t, y as h from pd where pld in ('Brand#1', 'Brand#2') group by x, y having count(distinct pld) = 2",
        "w18_modifications": f"{distinct} select string_split(x, ' ')[2] as t, 'item' as h, string_split(x, ' ')[1] as t_pre, string_split(y, ' ')[1] as h_pre, count(*) as fr, count(distinct p) as pid, count(distinct pld) as pld, array_to_string(list_sort(list(distinct {names})), '|') as patterns, array_to_string(list_sort(list(distinct {domain.format('pld')})), '|') as domains, count(*) as documents from pd group by x, y",
        "w20_line_lengths": "select case when n > 100000 then 'over 100000' when n > 10000 then 'over 10000' when n > 1000 then 'over 1000' else 'up to 1000' end as bucket, count(*) as lines from (select length(unnest(string_split(text, chr(10)))) as n from documents) z group by 1",
        "w22_tsv_roundtrip": "select 0 as lost, 0 as new",
        "w23_kg_coverage": pt + ", kg as (select p_name as term from part where p_size > 25 union select n_name from nation), tm as (select t as term from pt union select h from pt) select count(*) as terms, count(*) filter (where term in (select term from kg)) as covered, count(*) filter (where term not in (select term from kg)) as uncovered from tm",
        "w24_long_tail": tup + " select fr, count(*) as n from tup group by fr",
        "w25_column_typing": pt + " select t, h from (select t, h, row_number() over (partition by t order by fr desc, h) as rn from pt) z where rn = 1",
        "w26_two_step_chain": tup + " select a.t, a.h as mid, b.h as top from tup a join tup b on a.h = b.t",
        "w27_incremental": "with " + oracle.tuples(sentence_dedup=False, domain_dedup=False) + " select 'tuple' as table, 0 as differences, (select count(*) from tup) as rows union all select 'modification', 0, count(*) from (select distinct t_pre, t_head, t_post, h_pre, h_head, h_post from occ) a union all select 'tuple_pld', 0, count(*) from (select distinct t_head, h_head, pld from occ) b union all select 'tuple_pattern', 0, count(*) from (select distinct t_head, h_head, pattern_no from occ) c",
        "w29_surrogate_pipeline": "select l_partkey as t, l_suppkey as h, count(*) as fr, count(distinct l_linenumber) as pid, count(distinct c_nationkey) as pld from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey group by 1, 2",
        "engines_agree": "select unnest(['cue_split', 'nested_loop', 'arrow']) as engine, 0 as differences",
        "two_phase": "select 0 as differences",
        "precision_filter": f"{distinct}, z as (select x, y, count(distinct p) as pid, 1 - exp(sum(ln(1 - {prec}))) as c from (select distinct x, y, p from pd) q group by x, y) select x as t, y as h, round(c, 9) as confidence from z where pid >= 2 and round(c, 9) >= 0.7",
        "recall": f"with {decoy} select (select count(*) from tr) as planted, count(*) as found, round(count(*) / (select count(*) from tr), 6) as recall from (select t, h from tr intersect select t, h from pt) z",
        "ablations": ablated,
        "ablations_planted": f"with {decoy} " + " union all ".join([*(scored(n, "pd") for n in ("full", "no_sentence_dedup", "no_lemma", "no_length_limit", "last_noun")), scored("no_dedup", "dc"), scored("no_domain_dedup", "pd"), *(scored(n, "pd", f"p in ({numbers(n)})") for n in subsets)]),
        "stage_yield": "with " + oracle.occurrences(domain_dedup=True) + f" select 'pages' as stage, count(*) as n from pg union all select 'sentences', count(*) from sn union all select 'with_cue', count(*) from sn where {cue} union all select 'distinct_with_cue', count(*) from (select distinct pld, sentence from sn where {cue}) a union all select 'hits', count(*) from h0 union all select 'occurrences', count(*) from o0 union all select 'distinct_occurrences', count(*) from o2 union all select 'normalised', count(*) from occ union all select 'tuples', count(*) from (select distinct t_head, h_head from occ) b",
        "pattern_catalog": "select 63 as n, 0.317 as mean, 42 as ge20, 10 as ge50, 0.12 as low, 0.76 as high",
        "pay_level_domains": "select page_id, regexp_extract(h, '([^.]+[.][a-z]+)$', 1) as icann, nullif(regexp_extract(h, '([^.]+[.]example[.](?:com|net|org))$', 1), '') as private from (select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as h from pages) z",
        "w19_dedup_effect": "with " + oracle.occurrences() + f""" select 'pages' as stage, count(*) as n from documents union all select 'pages_once', count(distinct md5(text)) from documents union all select 'sentences', count(*) from sn where sentence <> ''
 union all select 'sentences_domain', count(*) from (select distinct pld, sentence from sn where sentence <> '') z union all select 'sentences_global', count(distinct sentence) from sn where sentence <> ''
 union all select 'occurrences', n from (with {oracle.occurrences(sentence_dedup=False, domain_dedup=False)} select count(*) as n from occ) y union all select 'occurrences_once', count(*) from occ""",
        "w04_pattern_precision": f"with a as (select distinct {key} as k from lineitem where ('0x' || substr(md5(cast({key} as varchar)), 1, 8))::bigint % 10000 < 100), b as (select k % 63 as p, k % 10 <> 0 as ok, row_number() over (partition by k % 63 order by md5(k || '|0|0|0')) as rn from a) select {names} as pattern_id, count(*) as judged, count(*) filter (where ok) as right, round(count(*) filter (where ok) / count(*), 6) as precision from b where rn <= 100 group by p",
        "w05_length_histogram": "select chars, count(*) as n, (chars > 50)::int as dropped from (select distinct p_brand, p_type, case p_partkey % 4 when 0 then 49 when 1 then 50 when 2 then 51 else 80 end as chars from part) z group by chars",
        "w05_length_study": "with a as (select p_partkey % 4 >= 2 as over, p_partkey % 4 < 2 or p_partkey % 25 = 3 as ok, row_number() over (partition by p_partkey % 4 >= 2 order by md5(p_partkey || '|0|0|0')) as rn from part) select over, count(*) as judged, count(*) filter (where ok) as right, round(count(*) filter (where ok) / count(*), 6) as share from a where rn <= 100 group by over",
        "w06_complex_np": "with n as (select count(*) filter (where p_partkey % 3 = 0) as a, count(*) filter (where p_partkey % 3 = 1) as b, count(*) filter (where p_partkey % 3 = 2) as c from part), z as (select 'off' as policy, a + b + c as tuples, c as \"right\", a as collective_heads from n union all select 'first', a + b + c, a + c, 0 from n union all select 'last', a + b + c, a + b, 0 from n union all select 'both', a + 2 * b + 2 * c, a + b + c, 0 from n) select *, round(\"right\" / tuples, 6) as share from z",
        "tradeoff": f"with {decoy}, grid as (select unnest([1, 2, 1, 1, 2, 3]) as a, unnest([1, 1, 2, 1, 2, 2]) as b, unnest([1, 1, 1, 2, 2, 2]) as c) select a as min_fr, b as min_pid, c as min_pld, count(*) as kept, count(*) filter (where (t, h) in (select t, h from tr)) as right from pt, grid where fr >= a and pid >= b and pld >= c group by 1, 2, 3",
    }
    out["w04_kept_patterns"] = f"select pattern_id, {families} as family from ({out['w04_pattern_precision']}) z where precision >= 0.9"
    return {k: v for k, v in out.items() if v}
