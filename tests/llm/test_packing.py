import zlib
from collections import Counter

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from vertexspark.llm import packing
from vertexspark.llm.token_ids import WordBpe


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 50), max_size=20))
def test_plan_places_every_piece_once(counts):
    plan = packing.plan(counts, 64)
    used = Counter()
    for pattern, times in plan:
        assert sum(pattern) <= 64
        for x in pattern:
            used[x] += times
    assert used == Counter(counts)


def test_exact_complements_leave_nothing():
    assert sum(t for _, t in packing.plan({40: 7, 24: 7, 30: 4, 20: 4, 14: 4}, 64)) == 11
    assert sum(t for _, t in packing.plan({32: 10}, 64)) == 5
    assert sum(t for _, t in packing.plan({33: 3, 11: 3, 12: 3, 8: 3}, 64)) == 3  # triples


def test_ids_are_those_of_the_tokenizer():
    from vertexspark import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    known, own = Tokenizer.from_file(path), WordBpe(path)
    for text in ["", " ", "a  b", "It's\nfine. ", "x\n\n y\tz", "naïve café — 你好 12345", " odd space", " lead", "a b\nc d", "🙂 end"]:
        assert np.frombuffer(own.encode(text), "<u4").tolist() == known.encode(text, add_special_tokens=False).ids


def test_fillings_against_all_combinations():
    from itertools import combinations_with_replacement

    rng = np.random.default_rng(3)
    for _ in range(60):
        counts = {int(x): int(n) for x, n in zip(rng.choice(np.arange(1, 40), 8, replace=False), rng.integers(0, 3, 8), strict=True)}
        have = packing._Counts(counts, 40)
        can = {sum(c) for k in (1, 2, 3) for c in combinations_with_replacement(sorted(counts), k) if all(c.count(x) <= counts[x] for x in c)}
        for gap in range(1, 40):
            found = have.filling(gap)
            assert (found is not None) == (gap in can) and (found is None or sum(found) == gap)


def test_spelled_out_special_tokens_are_those_of_the_tokenizer():
    from vertexspark import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    known, own = Tokenizer.from_file(path), WordBpe(path)
    for text in ["hello <|endoftext|> world", "<|endoftext|>", "<|endoftext|><|endoftext|> a", "x <|endoftext|", "a\n<|endoftext|>\n b  ", "<|endoftext|>end"]:
        assert np.frombuffer(own.encode(text), "<u4").tolist() == known.encode(text, add_special_tokens=False).ids


def test_pieces_and_places(spark):
    from vertexspark import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    known = Tokenizer.from_file(path)
    rows = [(k, "word " * (k * 13 % 90), "x") for k in range(60)] + [(100, "many words here " * 400, "x"), (101, None, "x"), (102, "", "x"), (3, "word", "x"), (3, "word", "x"), (None, "no key", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, length string")
    got = packing.pack(docs, path, 128, with_ids=True).collect()
    full = {}
    for r in got:
        assert zlib.crc32(np.array(r.ids, "<u4").tobytes()) == r.ids_crc32 and len(r.ids) == r.length <= 128
        full.setdefault(r.doc_id, []).append(r)
    long = sorted(full[100], key=lambda r: r.piece)
    assert [t for r in long for t in r.ids] == known.encode(rows[60][1], add_special_tokens=False).ids + [0]
    assert all(r.length == 128 for r in long[1:]) and long[1].start == long[0].length
    assert [r.ids for r in full[101]] == [[0]] and len(full[3]) == 3
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 128
    assert packing.pack(docs.limit(0), path).count() == 0
