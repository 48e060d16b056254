import pytest

from corpuslab.operators import annotate, compare, corpus, knowledge, markup, meta, query, texttypes


def docs_of(spark, *texts):
    return spark.createDataFrame([(i, lang, t) for i, (lang, t) in enumerate(texts)], "doc_id long, lang string, text string")


def found(df):
    return {(r.role, r.candidate) for r in df.collect()}


def test_contexts_of_english_enumerations(spark):
    docs = docs_of(spark, ("en", "We met patrol actors such as guards, scouts and night watchmen."), ("en", "He saw scouts and other patrol actors."), ("en", "A patrol actor is a kind of worker."))
    got = knowledge.krc(docs, ["patrol actor"])
    rows = {(r.doc_id, r.role, r.candidate) for r in got.collect()}
    assert {(0, "hyponym", "guard"), (0, "hyponym", "scout"), (0, "hyponym", "night watchman")} <= rows
    assert any(d == 1 and role == "hyponym" and c.endswith("scout") for d, role, c in rows) and (2, "hypernym", "worker") in rows
    counts = {r.role: (r.krcs, r.candidates) for r in knowledge.candidate_counts(got).collect()}
    assert counts["hypernym"] == (1, 1) and counts["hyponym"][0] == 2


def test_spanish_enumeration(spark):
    got = found(knowledge.krc(docs_of(spark, ("es", "Vimos actores de patrulla como guardias, vigías y serenos.")), ["actores de patrulla", "actor de patrulla"]))
    assert {("hyponym", "guardia"), ("hyponym", "vigía"), ("hyponym", "sereno")} <= got


def test_definitions(spark):
    docs = docs_of(spark, ("en", "In this leaflet a seed bank is understood as any shed where grain waits for spring."), ("en", "We drove past seed banks (the stores with blue doors) twice."), ("en", "Mountain seed bank: what hill farmers call a dry cellar."), ("en", "Nothing here."), ("en", "A seed bank is not described as a shop."), ("en", "A seed bank never means money."))
    rows = knowledge.definitions(docs, ["seed bank"])
    got = {r.doc_id: r for r in rows.collect()}
    assert set(got) == {0, 1, 2}
    assert got[0].kind == "verbal" and got[0].definiens == "any shed where grain waits for spring" and got[0].definiendum.endswith("seed bank")
    assert got[1].kind == "para" and got[1].definiendum_kind == "mwt" and got[2].kind == "para" and got[2].definiendum == "mountain seed bank" and not got[2].negated
    own = knowledge.definitions(docs_of(spark, ("en", "The seed banks are defined as cellars, not shops."), ("en", "A seed bank refers to a store.")), ["seed bank"])
    assert {(r.doc_id, r.definiendum_kind, r.negated) for r in own.collect()} == {(0, "concept", True), (1, "concept", False)}
    counts = {(r.kind, r.definiendum_kind): (r.definitions, r.negated) for r in knowledge.definition_counts(own.withColumn("corpus", own.lang)).collect()}
    assert counts == {("verbal", "concept"): (2, 1)}


def test_statement_that_defines_nothing(spark):
    docs = docs_of(spark, ("es", "Nadie ha definido nunca qué es un banco de semillas."), ("es", "El banco de semillas abre el lunes."), ("en", "Seed banks were never defined by law."))
    assert sorted(r.doc_id for r in knowledge.non_definitional(docs, ["banco de semillas", "seed bank"]).collect()) == [0, 2]


def test_multi_word_terms(spark):
    docs = docs_of(spark, ("en", "It was the non-local rural patrol actor again."), ("es", "Un actor ilegal y un actor no estatal, o un actor con capacidad propia."))
    got = {(r.lang, r.head, r.modifiers) for r in knowledge.modifiers(annotate.annotated_sentences(docs), {"en": ["actor"], "es": ["actor"]}).collect()}
    assert ("en", "actor", "non-local rural patrol") in got
    assert {("es", "actor", "ilegal"), ("es", "actor", "no estatal"), ("es", "actor", "con capacidad propia")} <= got


def test_variants_and_propositions(spark):
    rows = spark.createDataFrame([("en", "a", "hypernym", "b", "b"), ("en", "b", "hypernym", "c", "c"), ("en", "c", "hyponym", "a", "a")], "lang string, concept string, role string, candidate string, modifiers string")
    edges = knowledge.propositions(rows)
    assert {(r.specific, r.generic) for r in edges.collect()} == {("a", "b"), ("b", "c"), ("a", "c")}
    assert {(r.specific, r.generic, r.depth) for r in knowledge.closure(edges, 3).collect()} == {("a", "b", 1), ("b", "c", 1), ("a", "c", 1)}
    mapping = spark.createDataFrame([("b", "k"), ("c", "k")], "form string, concept string")
    assert {r.concept for r in knowledge.variants(rows.drop("concept"), mapping).collect()} == {"k", "a"}


def test_tokens_and_tags(spark):
    docs = docs_of(spark, ("en", "The non-state actor's 1,200 euros. He left!\nSee http://a.org/x now"), ("fr", "L'homme n'est pas là."), ("en", None))
    rows = annotate.annotated(docs).orderBy("doc_id", "pos").collect()
    assert [r.word for r in rows if r.doc_id == 0] == ["The", "non-state", "actor", "'s", "1,200", "euros", ".", "He", "left", "!", "See", "http://a.org/x", "now"]
    assert [r.word for r in rows if r.doc_id == 1] == ["L'", "homme", "n'", "est", "pas", "là", "."]
    assert [r.sent_id for r in rows if r.doc_id == 0] == [0] * 7 + [1] * 3 + [2] * 3
    assert [r.pos for r in rows if r.doc_id == 0] == list(range(13))
    tags = {r.word: r.tag for r in rows}
    assert tags["The"] == "DET" and tags["1,200"] == "NUM" and tags["."] == "PUNCT" and tags["est"] == "AUX"
    sentences = annotate.annotated_sentences(docs)
    model = annotate.fit_hmm(sentences)
    fast, slow = (sorted(map(str, f(sentences, model).collect())) for f in (annotate.tag_by_hmm, annotate.tag_row_by_row))
    assert fast == slow
    shares = {r.tagger: (r.tokens, r.agreed) for r in annotate.agreement(sentences, model).collect()}
    assert set(shares) == {"trained", "commonest"} and all(0 < agreed <= n == len(rows) for n, agreed in shares.values())


def test_tokens_of_each_language(spark):
    docs = docs_of(spark, ("en", "Don't take the dog's bone, we’ll go"), ("es", "Iba al mercado del pueblo a comprarlas y dándole pan, Carlos"), ("de", "Geht's"))
    got = {}
    for r in annotate.tokens(docs).orderBy("doc_id", "pos").collect():
        got.setdefault(r.doc_id, []).append(r.word)
    assert got[0] == ["Do", "n't", "take", "the", "dog", "'s", "bone", ",", "we", "’ll", "go"]
    assert got[1] == ["Iba", "a", "el", "mercado", "de", "el", "pueblo", "a", "comprar", "las", "y", "dándo", "le", "pan", ",", "Carlos"]
    assert got[2] == ["Geht's"]


def test_long_words_and_chains(spark):
    """Text without spaces or with endless lists neither recurses nor starts over at each character."""
    n = 100_000
    texts = ["x" * 1_000_000, "1," * n + "1", "a-" * n + "a", "a." * n, "a@" + "b." * n + "com", "a," * n, "it's" * n, "x, " * n + "and other seed banks."]
    docs = docs_of(spark, *[(k, t) for t in texts for k in ("en", "es", "fr")]).repartition(8)
    sizes = {r.doc_id: r.n for r in annotate.annotated(docs).groupBy("doc_id").count().withColumnRenamed("count", "n").collect()}
    assert sizes[0] == 1 and sizes[3] == 1 and sizes[6] == 1 and sizes[9] == 2 * n and len(sizes) == len(texts) * 3
    found = knowledge.krc(docs, ["seed bank"])
    assert found.count() > 0 and knowledge.definitions(docs, ["seed bank"]).count() == 0


PATTERNS = ["lemma=be tag=DET tag=NOUN", "tag=NOUN tag=NOUN", "word=the [] lemma=of", "lemma=and"]


@pytest.mark.parametrize("pattern", PATTERNS)
def test_three_plans_agree(spark, pattern):
    rows = annotate.annotated_sentences(spark.read.parquet("/root/testdata/sf0.001/documents.parquet")).cache()
    attr = query.anchors(query.parse(pattern))[0][1].attribute if query.anchors(query.parse(pattern)) else "lemma"
    lexicon, index = corpus.lexicon(rows, attr), corpus.index(rows, attr, 50)
    got = [{(r.doc_id, r.sent_id, r.pos, r.length, r.hit) for r in query.run(rows, pattern, how, lexicon, index).collect()} for how in "ABC"]
    assert got[0] == got[1] == got[2] and got[0]


def test_captures_and_quantifiers(spark):
    tokens = annotate.annotated_sentences(docs_of(spark, ("en", "It is a very plain old house and it is the end."))).cache()
    (first, second) = query.run(tokens, "lemma=be tag=DET (tag=ADV|NOUN)+:what").orderBy("pos").collect()
    assert first.what == "very plain old house" and second.what == "end" and first.hit == "is a very plain old house"
    for how in "AC":
        assert [(r.left, r.hit, r.right) for r in query.kwic(tokens, "word=plain", 2, how).collect()] == [("a very", "plain", "old house")]
        assert [(r.left, r.hit, r.right) for r in query.kwic(tokens, "word=It", 2, how).collect()] == [("", "It", "is a")]
    assert [r.hit for r in query.run(tokens, "[] []", "C").orderBy("pos").collect()] == ["It is", "a very", "plain old", "house and", "it is", "the end"]
    with pytest.raises(ValueError):
        query.parse("colour=red")
    with pytest.raises(ValueError):
        query.parse("(tag=NOUN")


def test_planner(spark):
    lexicon = spark.createDataFrame([("lemma", "en", "rare", 5, 5), ("word", "en", "the", 10**6, 10**5)], "attr string, lang string, value string, freq long, docs long")
    plan = lambda p: query.plan(query.rewrite(query.parse(p)), lexicon)
    assert plan("word=the lemma=rare") == "B" and plan("word=the tag=NOUN") == "C" and plan("word=the tag=ADJ* tag=NOUN") == "A"
    assert query.rewrite(query.parse("[]{0,0} [] []")) == (query.Test(None, (), 2, 2),)


def test_metadata_values(spark):
    df = spark.createDataFrame([(["X", "X"],), (["Y", "X"],), ([],)], "v array<string>")
    assert [r.c for r in df.select(meta.combination(df.v).alias("c")).collect()] == ["2 X", "X + Y", "(none)"]
    rows = spark.createDataFrame([(1, "en", 100, ["A", "B"]), (2, "en", 50, ["(none)"])], "doc_id long, lang string, tokens long, countries array<string>")
    got = {r.value: (r.weight, r.share) for r in texttypes.weights(rows, "countries").collect()}
    assert got == {"A": (100, 66.6667), "B": (100, 66.6667), "(none)": (50, 33.3333)}


def test_markup_and_storage(spark, tmp_path):
    docs = spark.createDataFrame([(1, 'a "b"', "x < y & z")], "doc_id long, source string, text string")
    (row,) = markup.doc_xml(docs, ("doc_id", "source")).collect()
    assert row.xml == '<doc doc_id="1" source="a &quot;b&quot;">\nx &lt; y &amp; z\n</doc>'
    markup.write_chunks(markup.doc_xml(docs, ("doc_id",)), str(tmp_path / "x"))
    assert "x &lt; y" in "\n".join(r.value for r in spark.read.text(str(tmp_path / "x")).collect())
    tokens = annotate.annotated_sentences(docs_of(spark, ("en", "One two."), ("fr", "Un deux."))).selectExpr("*", "'c' AS corpus", "'pdf' AS kind")
    built = corpus.build(tokens, str(tmp_path / "c"), ("corpus", "lang", "kind"))
    assert annotate.token_rows(corpus.subcorpus(built, "lang = 'fr'")).count() == 3 and "PartitionFilters: [isnotnull(lang" in corpus.subcorpus(built, "lang = 'fr'")._jdf.queryExecution().toString()
    assert {(r.value, r.freq) for r in corpus.lexicon(tokens).collect()} >= {(".", 1), ("two", 1)}


def test_leaders_and_contrast(spark):
    rows = spark.createDataFrame([("en", "hyponym", c, k) for c, k in [("x", "a"), ("x", "a"), ("y", "b"), ("x", "c")]], "lang string, role string, candidate string, org_type string")
    got = {r.org_type: (r.candidate, r.exception) for r in compare.leaders(compare.by_type(rows)).collect()}
    assert got == {"a": ("x", False), "b": ("y", True), "c": ("x", False)}
    counts = spark.createDataFrame([("en", "cat", 3), ("es", "gato", 1), ("en", "dog", 1)], "lang string, item string, n long")
    mapping = spark.createDataFrame([("en", "cat", "c"), ("es", "gato", "c")], "lang string, item string, concept string")
    assert {r.concept: r.found for r in compare.contrast(counts, mapping, "en", "es").collect()} == {"c": "shared", "en:dog": "only_en"}
