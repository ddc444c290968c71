"""Quality rules as a short-circuit cascade, in DataFrame expressions only.

Each rule is a cheap or costly predicate over features of a text.  A bounded
sample tells how often each rule rejects and what it costs, the features that it
needs included; the rules are then tried in order of rejections per second, and a
text that one rule rejects is not looked at by the later ones (a chain of CASE
branches).  The order changes the work, never the verdict.

:func:`passes` computes a feature only where a rule that needs it is reached;
:func:`judge` also reports the features, which therefore are computed for every
text, and saves the rules beyond them.

Defined results: a null or blank text has no words and fails the base rule; a
text of any length is read whole; repeated rows are judged alike; an empty
table gives an empty result; extra columns are kept by :func:`judge` and
:func:`passes`, except that columns of the result's names are replaced, and are
ignored by the query.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from vertexspark.llm.common import WHITE, fresh, words

SYMBOLS = "#*$%&|<>"
WINDOW = 8
SAMPLE_ROWS = 2000  # bound of the sample that orders the rules
TRIALS = 3  # timings of a rule; the least counts
BASE = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words")


@dataclass(frozen=True)
class Rule:
    """``rejects`` is a predicate, or makes one from a function that gives the column of a named feature."""

    name: str
    rejects: Column | Callable[[Callable[[str], Column]], Column]

    def test(self, get: Callable[[str], Column]) -> Column:
        return self.rejects(get) if callable(self.rejects) else self.rejects


def standard_rules() -> list[Rule]:
    return [
        Rule("symbols", lambda f: 10 * f("n_symbols") > f("n_words")),
        Rule("repeated_lines", lambda f: 100 * f("n_dup_lines") > 30 * f("n_lines")),
        Rule("short_words", lambda f: f("word_chars") < 2 * f("n_words")),
        Rule("long_words", lambda f: f("word_chars") > 20 * f("n_words")),
        Rule("shouting", lambda f: 5 * f("exclamations") > f("n_words")),
        Rule("capitals", lambda f: 2 * f("capitals") > f("word_chars")),
        Rule("few_letters", lambda f: 2 * f("letters") < f("word_chars")),
    ]


def base_rules() -> list[Rule]:
    """The two halves of :func:`base_failed` as rules of their own."""
    return [Rule("few_words", lambda f: f("n_words") < 20), Rule("repeated_words", lambda f: 100 * f("n_repeat_words") > 30 * f("n_words"))]


def _bind(value: Column, body) -> Column:
    """Evaluate ``value`` once and hand it to ``body`` as a lambda variable."""
    return F.transform(F.array(value), body)[0]


def _covered(hashes: Column) -> Column:
    """Words that lie in windows whose hash occurs twice or more."""

    def over(s: Column) -> Column:
        last = F.size(s) - 1
        twice = F.filter(s, lambda e, i: ((i > 0) & (F.get(s, i - 1)["h"] == e["h"])) | ((i < last) & (F.get(s, i + 1)["h"] == e["h"])))
        places = F.sort_array(F.transform(twice, lambda e: e["p"]))
        zero = F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("at"))
        add = lambda a, p: F.struct((a["n"] + F.least(F.lit(WINDOW), p - a["at"])).alias("n"), p.alias("at"))
        return F.aggregate(places, zero, add, lambda a: a["n"])

    return _bind(F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("p")))), over)


def _repeated(own: Column) -> Column:
    """Words in repeated windows; a window's hash is made from the hashes of its words, and only
    texts in which some window's hash repeats are sorted."""
    starts = F.sequence(F.lit(0), F.size(own) - WINDOW)
    windows = lambda h: F.transform(starts, lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(WINDOW)]))
    found = _bind(F.transform(own, lambda w: F.xxhash64(w)), lambda h: _bind(windows(h), lambda x: F.when(F.size(F.array_distinct(x)) < F.size(x), _covered(x)).otherwise(0)))
    return F.when(F.size(own) > WINDOW, found).otherwise(0).cast("long")


def _without(body: Column, pattern: str) -> Column:
    """Characters that runs of ``pattern`` take; no list of matches is made."""
    return F.length(body) - F.length(F.regexp_replace(body, F.lit(f"{pattern}+"), F.lit("")))


def feature(name: str, text: str = "text") -> Column:
    """One feature of a text as an expression of its own."""
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda x: F.btrim(x, F.lit(WHITE)) != "")
    made = {
        "n_words": lambda: F.size(words(F.col(f"`{text}`"))),
        "word_chars": lambda: F.length(F.translate(body, WHITE, "")),
        "n_symbols": lambda: F.length(body) - F.length(F.translate(body, SYMBOLS, "")),
        "n_lines": lambda: F.size(lines),
        "n_dup_lines": lambda: _bind(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))),
        "n_repeat_words": lambda: _bind(words(F.col(f"`{text}`")), _repeated),
        "exclamations": lambda: F.length(body) - F.length(F.translate(body, "!", "")),
        "capitals": lambda: _without(body, r"\p{Lu}"),
        "letters": lambda: _without(body, r"\p{L}"),
    }
    return made[name]().cast("long")


def features(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add the features of ``BASE``.

    Words and lines are split once a text and live only while its features are
    computed; they are never columns.
    """
    body = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    by_words = _bind(words(F.col(f"`{text}`")), lambda w: F.struct(F.size(w).cast("long").alias("n_words"), _repeated(w).alias("n_repeat_words")))
    by_lines = _bind(F.filter(F.split(body, "\n"), lambda x: F.btrim(x, F.lit(WHITE)) != ""), lambda x: F.struct(F.size(x).cast("long").alias("n_lines"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines")))
    w, x = fresh(docs, "by_words"), fresh(docs, "by_lines")
    out = docs.withColumns({w: by_words, x: by_lines, **{n: feature(n, text) for n in ("word_chars", "n_symbols")}})
    parts = {"n_words": w, "n_repeat_words": w, "n_lines": x, "n_dup_lines": x}
    return out.withColumns({n: F.col(at)[n] for n, at in parts.items()}).drop(w, x)


def base_failed() -> Column:
    return (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))


def from_features(name: str) -> Column:
    """Features of ``BASE`` from their columns, others from the column text."""
    return F.col(name) if name in BASE else feature(name)


def ordered(sample: DataFrame, rules: list[Rule], get: Callable[[str], Column] = from_features) -> list[Rule]:
    """The rules by rejections per second on ``sample``, best first.

    A rule's cost is the least of ``TRIALS`` timings less that of a job without a
    rule.  A rule that rejects nothing comes last, the cheaper one first.  On an
    empty sample the given order stays.
    """
    n = sample.count()
    if not n:
        return rules

    def timed(test: Column) -> tuple[float, int]:
        best = float("inf")
        for _ in range(TRIALS):
            began = time.perf_counter()
            hits = sample.select(F.count_if(test)).first()[0]
            best = min(best, time.perf_counter() - began)
        return best, hits

    idle = timed(F.lit(False))[0]
    figures = []
    for k, rule in enumerate(rules):
        took, hits = timed(rule.test(get))
        cost = max(took - idle, 1e-4)
        figures.append((hits / n / cost, -cost, -k))
    return [rules[k] for k in sorted(range(len(rules)), key=lambda k: figures[k], reverse=True)]


def bounded_sample(docs: DataFrame, rows: int = SAMPLE_ROWS, seed: int = 7) -> DataFrame:
    n = docs.count()
    return docs.sample(min(1.0, rows / max(n, 1)), seed) if n > rows else docs


def cascade(rules: list[Rule], get: Callable[[str], Column] = from_features) -> Column:
    """Name of the first rule that rejects, null if none; later rules are not evaluated."""
    chain = F.when(F.lit(False), F.lit(""))
    for rule in rules:
        chain = chain.when(rule.test(get), F.lit(rule.name))
    return chain


def _ordered_on_sample(docs: DataFrame, rules: list[Rule], text: str, sample_rows: int, with_features: bool, get) -> list[Rule]:
    probe = bounded_sample(docs.select(f"`{text}`"), sample_rows)
    probe = (features(probe, text) if with_features else probe).persist()  # of bounded size; computed anew if lost
    try:
        return ordered(probe, rules, get)
    finally:
        probe.unpersist()


def passes(docs: DataFrame, rules: list[Rule] | None = None, text: str = "text", sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """``docs`` with rejected_by and kept; a feature is computed only where a rule asks for it."""
    get = lambda name: feature(name, text)
    rules = _ordered_on_sample(docs, rules or [*base_rules(), *standard_rules()], text, sample_rows, False, get)
    return docs.withColumn("rejected_by", cascade(rules, get)).withColumn("kept", F.col("rejected_by").isNull())


def judge(docs: DataFrame, rules: list[Rule] | None = None, text: str = "text", sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """``docs`` with the features, base_failed, rejected_by and kept."""
    get = lambda name: F.col(name) if name in BASE else feature(name, text)
    rules = _ordered_on_sample(docs, rules or standard_rules(), text, sample_rows, True, get)
    judged = features(docs, text).withColumn("base_failed", base_failed())
    judged = judged.withColumn("rejected_by", F.when(F.col("base_failed"), F.lit("base")).otherwise(cascade(rules, get)))
    return judged.withColumn("kept", F.col("rejected_by").isNull())


def op4(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t,
                  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines,
                  regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
                  row_number() OVER () AS rid FROM documents),
wins AS (SELECT rid, i, array_to_string(w[i:i+7], ' ') AS win
         FROM (SELECT rid, w, unnest(range(1, len(w) - 6)) AS i FROM d WHERE len(w) >= 8)),
rep AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, win) AS c FROM wins) WHERE c >= 2),
cov AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest(range(i, i + 8)) AS p FROM rep) GROUP BY rid),
f AS (SELECT doc_id, t, len(w)::BIGINT AS n_words, len(lines)::BIGINT AS n_lines,
             length(array_to_string(w, ''))::BIGINT AS word_chars,
             (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
             (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
             coalesce(cov.n, 0)::BIGINT AS n_repeat_words
      FROM d LEFT JOIN cov USING (rid)),
b AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM f)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT (base_failed OR 10 * n_symbols > n_words OR 100 * n_dup_lines > 30 * n_lines
            OR word_chars < 2 * n_words OR word_chars > 20 * n_words
            OR 5 * len(regexp_extract_all(t, '!')) > n_words
            OR 2 * len(regexp_extract_all(t, '\p{Lu}')) > word_chars
            OR 2 * len(regexp_extract_all(t, '\p{L}')) < word_chars) AS kept
FROM b
"""
