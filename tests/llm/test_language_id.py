import itertools
import math

import numpy as np
from pyspark.sql import functions as F

from vertexspark.llm import language_id as lid


def brute(word, pieces, p):
    """Sum over all ways of cutting a word into pieces."""
    total = np.zeros(p.shape[1])
    for cuts in itertools.product((0, 1), repeat=len(word) - 1):
        parts, begin = [], 0
        for i, c in enumerate(cuts, 1):
            if c:
                parts.append(word[begin:i])
                begin = i
        parts.append(word[begin:])
        if any(x not in pieces and len(x) > 1 for x in parts):
            continue
        prob = np.ones(p.shape[1])
        for x in parts:
            prob = prob * (p[pieces.index(x)] if x in pieces else lid.FLOOR)
        total += prob
    return total


PIECES = ["a", "b", "ab", "ba", "aba", "▁", "▁a", "▁ab"]


def test_forward_sums_all_segmentations():
    p = np.random.default_rng(1).random((len(PIECES), 3))
    grid = lid.Lattice(PIECES)
    words = ["▁abab", "▁a", "▁bbab", "▁xab", "▁aabba", "▁ba"]
    got = grid.log_probabilities(words, grid.padded(p))
    for w in words:
        assert np.allclose(np.exp(got[w]), brute(w, PIECES, p))


def test_long_words_do_not_underflow():
    p = np.full((len(PIECES), 2), 1e-6)
    got = lid.Lattice(PIECES).log_probabilities(["▁" + "ab" * 500], lid.Lattice(PIECES).padded(p))
    assert all(math.isfinite(x) for v in got.values() for x in v)


def test_expected_counts_sum_to_the_pieces_of_a_word():
    grid = lid.Lattice(["a", "▁"])
    got = grid.expected({"▁aa": np.array([3.0])}, grid.padded(np.array([[0.5], [0.5]])))
    assert np.allclose(got[:2, 0], [6, 3])


def test_edge_rows_and_held_out(spark):
    from vertexspark import _tokenizer_assets

    rows = [(k, "the house of the river and the man" if k % 2 else "der mann und das haus am fluss", "en" if k % 2 else "de") for k in range(60)]
    rows += [(100, None, "en"), (101, "", None), (102, "123 456", "de"), (103, "the river", None), (103, "the river", None), (None, "das haus", "de")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("score", F.lit("x"))
    vocab = lid.vocabulary(_tokenizer_assets.path("piece_bpe_32k.model"))
    langs, p = lid.fit(docs.where("doc_id < 60"), vocab)
    got = lid.identify(docs, vocab, langs, p).collect()
    by = {}
    for r in got:
        by.setdefault(r.doc_id, []).append((r.lang_pred, r.score))
    assert len(got) == len(rows)
    assert by[100] == by[101] == by[102] == [("und", 0.0)]
    assert by[103][0] == by[103][1] and by[103][0][0] == "en" and by[None][0][0] == "de"
    assert all(by[k][0][0] == ("en" if k % 2 else "de") for k in range(60))
    empty = lid.identify(docs.limit(0), vocab, *lid.fit(docs.limit(0), vocab))
    assert empty.count() == 0


def plain_log(word, table, n_langs):
    """Forward sum over segmentations, one piece and one language list at a time."""
    longest = max(map(len, table))
    alpha = [np.ones(n_langs)] + [np.zeros(n_langs) for _ in word]
    for end in range(1, len(word) + 1):
        for k in range(1, min(end, longest) + 1):
            piece = word[end - k : end]
            if piece in table:
                alpha[end] = alpha[end] + alpha[end - k] * table[piece]
            elif k == 1:
                alpha[end] = alpha[end] + alpha[end - k] * lid.FLOOR
    return np.log(alpha[-1])


def test_query_against_plain_forward_sums(spark):
    from vertexspark import _tokenizer_assets

    sf = "/root/testdata/sf0.001"
    vocab = lid.vocabulary(_tokenizer_assets.path("piece_bpe_32k.model"))
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    langs, p = lid.fit(docs.where(~lid.held_out(F.col("doc_id"))).select("doc_id", "lang", "text"), vocab)
    table = {x: p[k] for k, x in enumerate(vocab)}
    got = {r.doc_id: r for r in lid.op2(spark, sf).collect()}
    rows = docs.orderBy("doc_id").limit(40).collect()
    for r in rows:
        words = [lid.MARK + w for w in (r.text or "").lower().split()]
        if not words or not any(c.isalpha() for c in r.text):
            assert got[r.doc_id].lang_pred == "und"
            continue
        if max(map(len, words)) > 100:
            continue  # would underflow without scaling
        total = sum(plain_log(w, table, len(langs)) for w in words)
        assert got[r.doc_id].lang_pred == langs[int(total.argmax())]
        assert abs(got[r.doc_id].score - 1 / np.exp(total - total.max()).sum()) < 1e-6


def test_more_languages_than_are_taken_in_one_go(spark, monkeypatch):
    rows = [(k, t, one) for k in range(40) for one, t in (("en", "the house of the river"), ("de", "der mann und das haus"), ("fr", "la maison de la ville"))]
    docs = spark.createDataFrame([(k, t, one) for k, (_, t, one) in enumerate(rows)], "doc_id long, text string, lang string")
    vocab = sorted({c for _, t, _ in rows for c in t if c != " "} | {"▁", "▁the", "▁der", "▁la", "au", "er"})
    whole = lid.fit(docs, vocab)
    monkeypatch.setattr(lid, "LANGUAGES", 2)
    parts = lid.fit(docs, vocab)
    assert whole[0] == parts[0] and np.allclose(whole[1], parts[1])
    assert all(r.lang == r.lang_pred for r in lid.identify(docs, vocab, *parts).collect())


def test_long_words_are_counted_in_parts():
    parts = lid.train_words("ab " + "x" * 70)
    assert parts[0] == "▁ab" and "".join(parts[1:]) == "▁" + "x" * 70 and max(map(len, parts)) == lid.TRAIN_WORD
