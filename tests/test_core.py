"""Unit tests of the extraction engine: catalog, text, tags, phrases, normalisation, aggregation, store and queries."""

from hyperrel import aggregate, catalog, chunk, filters, match, normalize, pipeline, planted, query, store, tagger, text
from hyperrel.functions.registry import lemma_python
from pyspark.sql import functions as F


def occ_of(spark, sentences, **changes):
    rows = [(i, f"d{i}.com", s) for i, s in enumerate(sentences)]
    pages = spark.createDataFrame(rows, "doc_key long, pld string, body string")
    return pipeline.occurrences(pages, pipeline.options(**changes))


def pairs(df):
    return {(r.pattern_id, r.t, r.h) for r in df.select("pattern_id", normalize.phrase("t").alias("t"), normalize.phrase("h").alias("h")).collect()}


def test_catalog_sums():
    p = catalog.all_patterns()
    assert len(p) == 63 and len({x.id for x in p}) == 63
    prec = sorted(x.precision for x in p)
    assert round(sum(prec) / 63, 3) == 0.317 and prec[31] == 0.28 and prec[0] == 0.12 and prec[-1] == 0.76
    assert [sum(x >= c for x in prec) for c in (0.15, 0.2, 0.3, 0.4, 0.5, 0.6)] == [57, 42, 28, 18, 10, 5]
    assert catalog.all_patterns("printed")[62].cue == catalog.all_patterns("printed")[61].cue


def test_every_pattern_renders_and_matches():
    cues = catalog.all_patterns()
    for p in cues:
        s = " " + catalog.render(p, "red gear", "promo item").rstrip(".").replace(",", " , ") + "  "
        s = " ".join(s.split(" "))
        import re

        s = " " + re.sub(" +", " ", s).strip() + "  "
        found = match.match_python(s, cues)
        assert p.id in {f[1] for f in found}, (p.id, s, found)


def test_planted_truth(spark, sf):
    part = spark.read.parquet(f"{sf}/part.parquet")
    occ = pipeline.occurrences(planted.planted(part).select("doc_key", "pld", "body"))
    got = aggregate.tuples(occ, "phrase").select("t", "h", "fr", "pid", "pld")
    want = planted.truth(part)
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_worked_tuple(spark):
    a = "The second rule of gardens, one of the most useful rules of plants, is based on a large number of tests."
    b = "This seems to break certain useful rules of plants such as weeding, the second rule of gardens, and watering."
    rows = [(1, "a.com", b), (2, "b.com", a), (3, "c.com", a), (4, "d.com", a)]
    occ = pipeline.occurrences(spark.createDataFrame(rows, "doc_key long, pld string, body string"))
    r = [x for x in aggregate.tuples(occ).collect() if (x.t, x.h) == ("rule", "rule")]
    assert len(r) == 1 and (r[0].fr, r[0].pid, r[0].pld) == (4, 2, 4)


def test_near_misses(spark):
    assert pairs(occ_of(spark, ["It is a.", "", "as as as", "the of and is a the"])) == set()


def test_longest_cue_wins(spark):
    got = pairs(occ_of(spark, ["tools such as red gears", "gears like other tools", "such tools as gears"]))
    assert ("p5", "red gear", "tool") in got and not any(i in ("p40", "p9") for i, _, _ in got)
    assert ("p11", "gear", "tool") in got and ("p10", "gear", "tool") in got


def test_lists(spark):
    got = pairs(occ_of(spark, ["fruits such as apples, pears and plums"]))
    assert {("p5", x, "fruit") for x in ("apple", "pear", "plum")} <= got
    assert len(pairs(occ_of(spark, ["fruits such as apples, pears and plums"], expand_lists=False))) == 1


def test_collective_and_policies(spark):
    assert ("p5", "gear", "tool") in pairs(occ_of(spark, ["a variety of tools such as gears"]))
    first = occ_of(spark, ["works of artists such as gears"]).select("h_head").first()[0]
    last = occ_of(spark, ["works of artists such as gears"], policy="last").select("h_head").first()[0]
    assert (first, last) == ("work", "artist")


def test_length_limit(spark):
    long = "q" * 51
    assert pairs(occ_of(spark, [f"{'q' * 50} is a tool"])) != set()
    assert pairs(occ_of(spark, [f"{long} is a tool"])) == set()
    assert pairs(occ_of(spark, [f"{long} is a tool"], max_entity_chars=None)) != set()


def test_engines_agree(spark, sf, request):
    d = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("doc_key"), F.col("source").alias("pld"), F.col("text").alias("body"))
    s = filters.dedup_sentences(text.sentences(d)).cache()
    request.addfinalizer(s.unpersist)
    ids = catalog.all_patterns(ids=("p1", "p5", "p8", "p10", "p21a", "p36", "p40", "p41"))
    base = match.find(s, ids, "cue_split")
    for engine in ("alternation", "nested_loop", "arrow"):
        other = match.find(s, ids, engine)
        assert base.exceptAll(other).count() == 0 and other.exceptAll(base).count() == 0, engine


def test_tagger_native_equals_python(spark):
    words = ["the", "red", "running", "walked", "biggest", "famous", "quickly", "42", ",", "::", "éa", "gears", "most", "e.g."]
    df = spark.createDataFrame([(words,)], "w array<string>")
    assert df.select(tagger.tags(F.col("w"))).first()[0] == "".join(map(tagger.tag_word, words))


def test_normalisation(spark):
    df = spark.createDataFrame([('"The Dog\'s House!',), ("end.of day.",), ("Physics",)], "x string")
    out = [r[0] for r in df.select(normalize.inner_punct(normalize.quotes(normalize.case_trim(F.col("x"))))).collect()]
    assert out == ["the dog's house", "end of day", "physics"]
    words = ["physics", "data", "cities", "boxes", "glass", "gears", "bus", "people"]
    got = [r[0] for r in spark.createDataFrame([(w,) for w in words], "w string").select(normalize.lemma_word(F.col("w"))).collect()]
    assert got == [lemma_python(w) for w in words] == ["physic", "datum", "city", "box", "glass", "gear", "bus", "person"]


def test_domains(spark):
    urls = ["https://www.a.b.example.com:80/x", "http://shop.co.uk/", "http://x.shop.co.uk", "http://10.0.0.1/a", "nothing", None, "https://com/"]
    df = spark.createDataFrame([(u,) for u in urls], "u string")
    assert [r[0] for r in df.select(text.pay_level_domain(F.col("u"))).collect()] == ["example.com", "shop.co.uk", "shop.co.uk", "10.0.0.1", None, None, None]
    assert df.select(text.pay_level_domain(F.col("u"), private_suffixes=text.PRIVATE)).first()[0] == "b.example.com"


def test_sentences(spark):
    df = spark.createDataFrame([(1, "d", "One is here. Two e.g. this!\n\nThree?"), (2, "d", None)], "doc_key long, pld string, body string")
    assert [(r.sent_no, r.sentence) for r in text.sentences(df).orderBy("sent_no").collect()] == [(0, "One is here"), (1, "Two e.g. this"), (4, "Three")]
    assert text.sentences(df, mode="off").count() == 2


def test_visible_text(spark):
    html = "<html><!-- x --><script>var a='<p>';</script><p>A &amp; B</p><div class=\"ad\">buy</div>C</html>"
    df = spark.createDataFrame([(html,)], "h string")
    assert df.select(text.visible_text(F.col("h"))).first()[0].split("\n") == ["A & B", "buy", "C"]
    assert "buy" not in df.select(text.visible_text(F.col("h"), "drop")).first()[0]


def test_dedup_options(spark):
    rows = [(i, "a.com" if i < 2 else "b.com", "red gear is a tool") for i in range(3)]
    pages = spark.createDataFrame(rows, "doc_key long, pld string, body string")
    n = lambda **c: pipeline.occurrences(pages, pipeline.options(**c)).count()
    assert n() == 2 and n(dedup="none") == 3 and n(dedup="domain", keep="none") == 1
    assert n(sentence_scope="global") == 1 and pipeline.occurrences(pages, pipeline.options(page_dedup=True)).count() == 1


def test_aggregations_agree_and_partitions_dont_matter(spark, sf, request):
    part = spark.read.parquet(f"{sf}/part.parquet")
    occ = pipeline.occurrences(planted.planted(part).select("doc_key", "pld", "body")).cache()
    request.addfinalizer(occ.unpersist)
    a = aggregate.tuples(occ).select("t", "h", "fr", "pid", "pld")
    for n in (1, 5):
        b = aggregate.tuples_simple(occ.repartition(n))
        assert a.exceptAll(b).count() == 0
    assert a.agg(F.sum("fr")).first()[0] == occ.count()
    assert aggregate.modifications(occ).agg(F.sum("fr")).first()[0] == occ.count()


def test_store_and_queries(spark, sf, tmp_path):
    part = spark.read.parquet(f"{sf}/part.parquet")
    occ = pipeline.occurrences(planted.planted(part).select("doc_key", "pld", "body"))
    s = store.write(occ, str(tmp_path / "s"), buckets=4, grain="phrase")
    every = query.all_tuples(s).cache()
    one = every.orderBy("t", "h").first()
    assert query.is_a(s, one.t.upper(), one.h).count() == 1
    assert query.where(s, t=one.t).count() == every.where(F.col("t") == one.t).count()
    plan = query.where(s, t=one.t)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(bucket" in plan and "PushedFilters: [IsNotNull(t)" in plan
    p = query.expand(s, query.is_a(s, one.t, one.h), "patterns")
    ids = [r.pattern_id for r in p.collect()]
    assert one.t in {r.t for r in query.where(s, pattern_ids=ids).collect()}
    plds = [r.pld for r in query.expand(s, query.is_a(s, one.t, one.h), "plds").collect()]
    assert one.t in {r.t for r in query.where(s, pld_ids=plds).collect()}
    assert next(query.cursor(every)) is not None
    store.to_tsv(every, str(tmp_path / "tsv"))
    back = store.from_tsv(spark, str(tmp_path / "tsv"))
    assert every.exceptAll(back).count() == 0


def test_one_scan_for_all_patterns(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("doc_key"), F.col("source").alias("pld"), F.col("text").alias("body"))
    plan = pipeline.hits(d, pipeline.options())._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 1 and "Cartesian" not in plan and "NestedLoop" not in plan


def test_empty_input(spark):
    assert pipeline.run(spark.createDataFrame([], "doc_key long, pld string, body string")).count() == 0
    assert chunk.COLLECTIVE


def test_all_list_members_and_long_sentences(spark):
    names = [f"{a}{b}ton" for a in "bdfgklmnpr" for b in ("a", "e", "i", "o", "u")]
    long = "pear " * 1000  # a cue on either side of the 5,000th character
    rows = [(1, "a", "we saw towns such as " + ", ".join(names) + " ."), (2, "a", long[:4990] + " and rivers such as volga in the east")]
    occ = pipeline.occurrences(spark.createDataFrame(rows, "doc_key long, pld string, body string"))
    got = {(r.doc_key, r.t_head, r.h_head) for r in occ.where("pattern_id <> 'p40'").collect()}
    assert {(1, n, "town") for n in names} <= got and (2, "volga", "river") in got


def found(spark, *sentences, **changes):
    """{(pattern, t_pre, t_head, t_post, h_pre, h_head, h_post)} of each sentence."""
    return {tuple(r[:7]) for r in occ_of(spark, sentences, **changes).select("pattern_id", *normalize.PHRASE).collect()}


def test_sentences_read_by_hand(spark):
    """Expected values written by hand, for one sentence of each kind of pattern."""
    want = {
        "Small dogs food is a product of farms.": ("p8", "small dog", "food", "", "", "product", "of farm"),
        "The two old mills were a landmark.": ("p8d", "old", "mill", "", "", "landmark", ""),
        "Rivers and other waters of the north rise.": ("p1", "", "river", "", "", "water", "of the north rise"),
        "Birds, especially red robins, sing.": ("p2", "red", "robin", "", "", "bird", ""),
        "Such old tools as hammers.": ("p10", "", "hammer", "", "old", "tool", ""),
        "Examples of heavy metals are leads.": ("p14", "", "lead", "", "heavy", "metal", ""),
        "Iron is the strongest metal.": ("p20a", "", "iron", "", "", "metal", ""),
        "The finest gem is ruby.": ("p21a", "", "ruby", "", "", "gem", ""),
        "The most useful gems are rubies.": ("p21d", "", "ruby", "", "", "gem", ""),
        "Compare red apples with fruits.": ("p37", "red", "apple", "", "", "fruit", ""),
        "Animals, whether cats or not, sleep.": ("p36", "", "cat", "", "", "animal", ""),
        "Gold, one of the rare metals, shines.": ("p12a", "", "gold", "", "rare", "metal", ""),
        "The second law of gases, a kind of rule.": ("p28a", "second", "law", "of gas", "", "rule", ""),
        "Metals e.g. tin.": ("p27a", "", "tin", "", "", "metal", ""),
    }
    for sentence, row in want.items():
        got = found(spark, sentence)
        assert row in got, (sentence, got)


def test_numbers_are_no_premodifiers(spark):
    got = found(spark, "tools such as two hammers", "animals including 12 red cats")
    assert {r[:3] for r in got} == {("p5", "", "hammer"), ("p3a", "red", "cat")}
    limited = found(spark, "very old big red cats and other animals", max_pre=1)
    assert {r[1] for r in limited} == {"red"}


def test_gap_is_one_phrase_of_any_length(spark):
    long = "such " + " ".join(f"fine{i}" for i in range(9)) + " tools as gears"
    assert ("p10", "gear", " ".join(f"fine{i}" for i in range(9)) + " tool") in pairs(occ_of(spark, [long], max_entity_chars=None))
    assert not {i for i, _, _ in pairs(occ_of(spark, ["the best thing that i have ever seen in towns is paint"]))} & {"p21a"}


def test_evidence_keeps_its_case_and_exact_copies_go(spark):
    rows = [(1, "a", "Red Gear is a Tool."), (2, "a", "red gear is a tool."), (3, "a", "Red Gear is a Tool.")]
    pages = spark.createDataFrame(rows, "doc_key long, pld string, body string")
    occ = pipeline.occurrences(pages, pipeline.options(dedup="sentence"))
    assert sorted((r.doc_key, r.sentence, r.t_head) for r in occ.collect()) == [(1, "Red Gear is a Tool", "gear"), (2, "red gear is a tool", "gear")]


def test_cue_filter_stands_below_the_first_exchange(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("doc_key"), F.col("source").alias("pld"), F.col("text").alias("body"))
    plan = pipeline.hits(d, pipeline.options())._jdf.queryExecution().executedPlan().toString()
    below = plan[plan.rindex("Exchange") :]
    assert "RLIKE" in below and "xxhash64" in plan and "sentence" in below


def test_domains_by_rules(spark):
    urls = ["http://a.b.shop.ck", "http://www.ck", "http://x.www.ck", "http://one.two.unknown", "http://shop.ck"]
    df = spark.createDataFrame([(u,) for u in urls], "u string")
    got = [r[0] for r in df.select(text.pay_level_domain(F.col("u"), ("*.ck", "!www.ck"))).collect()]
    assert got == ["b.shop.ck", "www.ck", "www.ck", "two.unknown", None]


def test_outside_tagger(spark):
    def load():
        return lambda words: ["NN" if w not in ("red", "the") else "JJ" for w in words]

    a = found(spark, "red gears are a tool", tags=tagger.external(load))
    assert a == {("p8c", "red", "gear", "", "", "tool", "")}


def test_archives_in_small_pieces(spark, tmp_path):
    from hyperrel.sources import warc

    bodies = ["x" * 10, "\x1f\u008b\b" * 50, "y" * 200_000, "", "z"]
    rows = [(i, f"http://h/{i}", b) for i, b in enumerate(bodies)]
    pages = spark.createDataFrame(rows, "doc_key long, url string, body string")
    assert warc.write_warc(pages.coalesce(1), f"file://{tmp_path}/w") == len(rows)
    for size in (37, 1000, 1 << 20):
        assert sorted(map(tuple, warc.read_warc(spark, f"file:{tmp_path}/w", size).collect())) == rows
    (name,) = [str(p) for p in (tmp_path / "w").iterdir()]
    end = (tmp_path / "w" / "00000.warc.gz").stat().st_size
    assert [r[0] for a in range(0, end, 50) for r in warc.records(name, a, min(end, a + 50), buffer=7)] == list(range(len(rows)))


def test_store_merges_and_drills_down(spark, tmp_path):
    rows = [(i, f"d{i % 3}.com", f"red gears and other tools, seen {i}") for i in range(150)] + [(200, "d9.com", "Red gear is a tool")]
    occ = occ_of_pages(spark, rows)
    one = store.write(occ, str(tmp_path / "one"), buckets=4)
    half = [store.write(occ.where(f"doc_key % 2 = {k}"), str(tmp_path / f"h{k}"), buckets=4) for k in (0, 1)]
    both = store.merge_stores(*half, str(tmp_path / "both"))
    for name in ("link", "tuple", "tuple_by_h", "tuple_pattern", "tuple_pld", "modification", "evidence"):
        a, b = both.table(name), one.table(name)
        assert a.select(*b.columns).exceptAll(b).count() == 0 and a.count() == b.count(), name
    r = query.is_a(one, "Gears", "tools").collect()
    assert [(x.t, x.h, x.fr, x.pid, x.pld) for x in r] == [("gear", "tool", 151, 2, 4)]
    assert len(store.nested(one).first().documents) == 151
    m = query.expand(one, query.is_a(one, "gear", "tool"), "modifications")
    assert {(x.t_pre, x.fr, x.pid, x.pld) for x in m.collect()} == {("red", 151, 2, 4)}
    assert {x.pattern_id for x in query.expand_modifications(one, m, "patterns").collect()} == {"p1", "p8"}
    assert query.where(one, pld_ids=["d0.com", "d9.com"]).count() == 1 and query.where(one, pld_ids=["d0.com", "nowhere"]).count() == 0


def occ_of_pages(spark, rows):
    return pipeline.occurrences(spark.createDataFrame(rows, "doc_key long, pld string, body string"), pipeline.options(dedup="none"))
