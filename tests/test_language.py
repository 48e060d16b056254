import unicodedata

import pytest
from pyspark.sql import functions as F

from corpuslab.functions import lid, text
from corpuslab.operators import compose, corpus, ingest, select


def one(spark, value, column):
    return spark.createDataFrame([(value,)], "text string").select(column(F.col("text")).alias("x")).first().x


def fake_mix(spark, rows):
    """rows: (doc_id, {label: bytes}), put through the dictionary rule of doc_mix."""
    lines = [(d, k, b) for d, labels in rows for k, b in labels.items()]
    df = spark.createDataFrame(lines, "doc_id long, label string, bytes long").groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("label", "bytes"))).alias("label_bytes"))
    df = df.withColumn("total_bytes", F.aggregate(F.map_values("label_bytes"), F.lit(0).cast("long"), lambda a, x: a + x))
    kept = F.map_filter("label_bytes", lambda k, v: v * (F.size("label_bytes") + 1) >= F.col("total_bytes"))
    return df.withColumn("kept", kept).withColumn("n_labels", F.size("kept")).withColumn("class", F.array_join(F.array_sort(F.map_keys("kept")), "+")).withColumn("class_kind", F.when(F.col("n_labels") > 1, "combo").when(F.col("class").isin("short", "unknown"), F.col("class")).otherwise("mono"))


def test_example_dictionary(spark):
    (row,) = fake_mix(spark, [(1, {"fr": 37, "es": 36, "en": 26, "short": 1})]).collect()
    assert {k: round(v / row.total_bytes, 2) for k, v in row.kept.items()} == {"fr": 0.37, "es": 0.36, "en": 0.26}


def test_floor_and_threshold_edges(spark):
    mix = fake_mix(spark, [(1, {"en": 75, "fr": 25}), (2, {"en": 80, "fr": 20}), (3, {"en": 7999, "fr": 2001})])
    classes = {r.doc_id: r["class"] for r in mix.collect()}
    assert classes[1] == "en"
    assert sorted(r.doc_id for r in select.by_share(mix, "en").collect()) == [2]
    counts = {r.percent: r.files for r in select.sweep(mix).where("lang = 'en'").collect()}
    assert [counts.get(p, 0) for p in select.GRID] == sorted((counts.get(p, 0) for p in select.GRID), reverse=True)
    assert select.selected(mix, 51).groupBy("doc_id").count().where("count > 1").count() == 0


@pytest.mark.parametrize("line, label", [("the of and to zz zz", "en"), ("the of und der zz", "unknown"), ("the of and und der", "en"), ("the of and!", "short"), ("xxxx yyyy zzzz", "unknown"), ("THE END OF THE ROAD!!", "en"), ("", "short"), ("!!!", "short")])
def test_labels(spark, line, label):
    assert one(spark, line, lid.labelled_lines)[0].d.label == label


def test_short_is_ten_characters_or_fewer(spark):
    assert [one(spark, t, lid.labelled_lines)[0].d.label for t in ("the of and", "the of andy")] == ["short", "en"]


def test_cleaning(spark):
    assert one(spark, "THE END OF THE ROAD!!", lid.clean_line) == "the end of the road"
    assert one(spark, "a-b, «c» 1€", lid.clean_line) == "a b c 1"
    assert one(spark, "a-b", lambda c: lid.clean_line(c, "delete")) == "ab"


def test_lines(spark):
    value = "a\tb\rc\nd"
    assert len(one(spark, value, text.split_lines)) == 4 and len(one(spark, value, lambda c: text.split_lines(c, "newline"))) == 3


def test_normalise(spark):
    docs = spark.createDataFrame([(1, "é a​b\r\nc"), (2, "plain"), (3, None)], "doc_id long, text string")
    got = {r.doc_id: r.text for r in text.normalise(docs).collect()}
    assert got == {1: unicodedata.normalize("NFC", "é ab\nc"), 2: "plain", 3: None}


def test_html(spark):
    page = "<head><title>t</title></head><script>var t='</p>';</script><!-- ad --><p>One<br>two &amp;lt; &lt;b</p><style>p{}</style>"
    assert one(spark, page, text.html_to_text) == "One\ntwo &lt; <b"
    assert "One" in one(spark, page, text.parsed_text) and "var" not in one(spark, page, text.parsed_text)


def test_one_word_lines(spark):
    assert one(spark, "\n".join("abcdefghijkl"), text.one_word_lines) and not one(spark, "a b\nc d\ne f\ng h", text.one_word_lines) and not one(spark, None, text.one_word_lines)


def test_exclusion(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "  \n"), (4, "!!!"), (5, "x")], "doc_id long, text string")
    kept, out = ingest.exclude_empty(docs)
    assert sorted(r.doc_id for r in kept.collect()) == [4, 5]
    assert {r.doc_id: r.reason for r in out.collect()} == {1: "missing", 2: "empty", 3: "empty"}


def test_bytes_add_up_and_ways_agree(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    lines = lid.line_table(docs)
    total = docs.select(F.sum(F.octet_length("text") - F.size(text.split_lines(F.col("text"))) + 1)).first()[0]
    assert lines.agg(F.sum("bytes")).first()[0] == total
    mix = lid.doc_mix(docs)
    in_row = {(r.doc_id, r.label): r.bytes for r in mix.select("doc_id", F.explode("label_bytes").alias("label", "bytes")).collect()}
    assert in_row == {(r.doc_id, r.label): r.bytes for r in lid.doc_bytes_exploded(docs).collect()}
    shares = mix.select(F.aggregate(F.map_values("kept"), F.lit(0).cast("long"), lambda a, x: a + x).alias("k"), "total_bytes").collect()
    assert all(r.k <= r.total_bytes for r in shares)


def test_trained_backends_on_held_out_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    profile = lid.fit_profile(docs).cache()
    odd = docs.where("doc_id % 2 = 1")
    for labels in (lid.label_by_join(odd, profile), lid.label_hashed(odd, profile).select("doc_id", "label", "bytes")):
        by = labels.where(F.col("label").isin(*lid.LANGUAGES)).groupBy("doc_id", "label").agg(F.sum("bytes").alias("b")).groupBy("doc_id").agg(F.max_by("label", "b").alias("label"))
        right = by.join(odd.select("doc_id", "lang"), "doc_id").select(F.avg((F.col("label") == F.col("lang")).cast("double"))).first()[0]
        assert right > 0.98


def test_printed_tables(spark):
    rows = [("en", 874757), ("fr", 106946), ("es", 79278), ("ar", 7046), (None, 33533)]
    mix = spark.createDataFrame([(k or "unknown", "mono" if k else "unknown", n) for k, n in rows], "class string, class_kind string, n long")
    # as many rows as the table has files would be slow to make; a thousandth has the same shares
    small = mix.withColumn("k", F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.round(F.col("n") / 100).cast("int")))))
    table = {r.language: r.percent for r in compose.language_table(small).collect()}
    assert table["Total"] == 100 and abs(table["en"] - 79.41) < 0.02 and abs(table["fr"] - 9.71) < 0.02 and abs(table["es"] - 7.20) < 0.02 and abs(table["ar"] - 0.64) < 0.02 and abs(table["Other"] - 3.04) < 0.02
    parts = [("en", 858657, 1608, 1983, 0.7825), ("fr", 104602, 196, 235, 0.7426), ("es", 76919, 118, 142, 0.7780)]
    files = [(lang, kind, round(tokens * 10000 * (share if kind == "pdf" else 1 - share)), round(words * 5000)) for lang, _, words, tokens, share in parts for kind in ("pdf", "html")]
    out = {r.lang: r for r in corpus.sizes(spark.createDataFrame(files, "lang string, kind string, tokens long, word_tokens long")).collect()}
    assert out["Total"].tokens == 2360 * 10000 and out["Total"].word_tokens == 1922 * 10000
    assert abs(out["Total"].pdf_share - 76.77) < 0.01 and abs(out["Total"].weighted_pdf_share - 77.83) < 0.01


def test_text_layers_of_binary_files(spark, tmp_path):
    (tmp_path / "a.bin").write_bytes(b"plain words")
    (tmp_path / "b.bin").write_bytes(b"\xff\xfe")
    files = spark.read.format("binaryFile").load(str(tmp_path))
    rows = {r.path.rsplit("/", 1)[1]: (r.text, r.error and r.error.split(":")[0]) for r in text.from_text_layer(files, lambda data: data.decode()).collect()}
    assert rows == {"a.bin": ("plain words", None), "b.bin": (None, "UnicodeDecodeError")}


def test_rows_that_nfc_may_change_are_found(spark):

    odd = [chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000 and unicodedata.normalize("NFC", chr(c)) != chr(c)]
    rows = spark.createDataFrame([(i, f"a{c}b") for i, c in enumerate([*odd, "e\u0301", "\u1100\u1161", "é", "plain"])], "doc_id long, text string")
    assert rows.where(~rows.text.rlike(text.MAY_COMPOSE)).orderBy("doc_id").select("text").collect() == [("aéb",), ("aplainb",)]


ODD = ["The of and the zweimal ein Wort.", "", "été l'été d’où", "THE OF AND IS IT", "x " * 40, "漢字 かな 漢字 かな 漢字 かな", "a  b -- c", "der die das und den dem\n\nla casa de los niños y el perro\tle chat et la souris", "𝒳𝒴𝒵 der die 𝒳 das und"]


def test_words_are_scored_once_with_the_same_labels(spark, monkeypatch):
    docs = spark.createDataFrame([(i, "en" if i % 2 else None, t) for i, t in enumerate(ODD)] + [(99, "de", None)], "doc_id long, lang string, text string")
    profile = lid.fit_profile(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"))
    # by definition: every n-gram of every line
    weight = {(r.gram, r.lang): r.weight for r in profile.collect()}
    want = set()
    for r in lid.line_grams(docs).collect():
        met = [g for g in r.grams if (g, "en") in weight]
        total = {x: sum(weight[g, x] for g in met) for x in lid.LANGUAGES}
        want.add((r.doc_id, r.line_no, "short" if r.short else max(sorted(total), key=total.get) if met else "unknown", r.bytes))
    hashed = sorted(map(tuple, lid.label_hashed(docs, profile).collect()), key=str)
    for common, chars, known in ((1 << 18, 1 << 20, 1 << 18), (3, 7, 2)):
        for name, value in (("COMMON_WORDS", common), ("CHARS", chars), ("KNOWN_WORDS", known)):
            monkeypatch.setattr(lid, name, value)
        assert {tuple(r) for r in lid.label_by_join(docs, profile).collect()} == want
        assert {tuple(r) for r in lid.label_by_table(docs, profile).collect()} == want
        assert sorted(map(tuple, lid.label_hashed(docs, profile).collect()), key=str) == hashed


def test_a_profile_counts_words_before_their_n_grams(spark, monkeypatch):
    from corpuslab import sql

    staged, docs = [], spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    monkeypatch.setattr(lid, "stage", lambda df, label: staged.append(df) or df)
    profile = lid.fit_profile(docs)
    assert sql.exchanges(staged[0]) == 2  # words, then their n-grams
    every = lid.line_grams(docs).where("NOT short").select("lang", F.explode("grams").alias("gram")).groupBy("gram", "lang").agg(F.count(F.lit(1)).alias("n"))
    assert sorted(map(tuple, staged[0].select("gram", "lang", "n").collect())) == sorted(map(tuple, every.collect())) and profile.count() == 4 * 4000


def test_lines_are_cleaned_once(spark):
    plan = lid.doc_mix(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("p{S}") == 1


def test_ablations_read_texts_once_and_agree(spark, monkeypatch):
    from corpuslab.plans.database import ABLATIONS

    docs = spark.createDataFrame([(i, t) for i, t in enumerate(ODD)] + [(99, None)], "doc_id long, text string")
    got = sorted(map(tuple, lid.ablations(docs, ABLATIONS).collect()))
    assert got == sorted((name, r.doc_id, r.class_kind) for name, rules in ABLATIONS.items() for r in lid.doc_mix(docs, **rules).collect())
    staged = []
    monkeypatch.setattr(lid, "stage", lambda df, label: staged.append(df) or df)
    lid.ablations(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"), ABLATIONS)
    plan = staged[0]._jdf.queryExecution().optimizedPlan().toString()
    assert len(staged) == 1 and plan.count("p{S}") == 3 and plan.count("parquet") == 1
