from pyspark.sql import functions as F

from vertexspark.llm import quality_rules as q


def repeated_words(words):
    seen = {}
    for i in range(len(words) - 7):
        seen.setdefault(tuple(words[i : i + 8]), []).append(i)
    return len({p for at in seen.values() if len(at) > 1 for i in at for p in range(i, i + 8)})


def test_features_against_plain_python(spark):
    import re

    texts = [None, "", " \n ", "a " * 30, "one two three four five six seven eight " * 3, "x#y *z\nx#y *z\n\nlast", "a b c d e f g h i j\n" * 2 + "k", "Ü ß 你好"]
    docs = spark.createDataFrame([(k, t, "e") for k, t in enumerate(texts)], "doc_id long, text string, n_words string")
    for r in q.judge(docs).collect():
        t = texts[r.doc_id] or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), repeated_words(w))
        assert r.base_failed == (len(w) < 20 or 100 * r.n_repeat_words > 30 * len(w))


def test_order_does_not_change_the_verdict(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    rules = q.standard_rules()
    f = q.features(docs)
    a = f.select("doc_id", q.cascade(rules).isNull().alias("k")).collect()
    b = f.select("doc_id", q.cascade(rules[::-1]).isNull().alias("k")).collect()
    assert sorted(a) == sorted(b)
    assert {r.name for r in q.ordered(f, rules)} == {r.name for r in rules}
    assert q.judge(docs.limit(0)).count() == 0


def test_a_rejected_text_is_not_looked_at_again(spark):
    boom = F.raise_error(F.lit("looked at")).cast("boolean")
    got = spark.range(3).select(q.cascade([q.Rule("all", F.col("id") >= 0), q.Rule("boom", boom)]).alias("r"))
    assert {r.r for r in got.collect()} == {"all"}


def test_lazy_features_give_the_same_verdict(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    lazy = {r.doc_id: r.kept for r in q.passes(docs).collect()}
    assert lazy == {r.doc_id: r.kept for r in q.judge(docs).collect()}
    assert {True, False} <= set(lazy.values())


def test_clashing_names_and_a_very_long_text(spark):
    long = "Word number! " * 200_000 + "\n" + "tail line\n" * 3
    docs = spark.createDataFrame([(1, long, 5, 6), (1, long, 5, 6), (None, None, 5, 6)], "doc_id long, text string, _words int, _by_words int")
    got = q.judge(docs).collect()
    assert {(r._words, r._by_words) for r in got} == {(5, 6)}
    assert [(r.n_words, r.n_dup_lines, r.n_repeat_words) for r in got if r.text] == [(400_006, 2, repeated_words(long.split()))] * 2
    assert [r.kept for r in got if r.text is None] == [False]
