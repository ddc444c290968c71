import pytest

from vertexspark.llm import mixing


def slow_fill(sizes, weights, cap):
    """Share out, clamp what is above, share the excess again, until nothing is."""
    total, fixed = float(sum(sizes)), set()
    goals = [0.0] * len(sizes)
    while True:
        left = total - sum(cap * sizes[k] for k in fixed)
        weight = sum(w for k, w in enumerate(weights) if k not in fixed)
        goals = [cap * sizes[k] if k in fixed else left * weights[k] / weight for k in range(len(sizes))]
        over = {k for k in range(len(sizes)) if k not in fixed and goals[k] > cap * sizes[k]}
        if not over:
            return goals
        fixed |= over


@pytest.mark.parametrize("sizes", [[10, 10, 10], [1, 100, 1000], [0, 5, 5], [7], [1, 1, 1, 1, 1, 1000]])
def test_water_filling(sizes):
    weights = [mixing.WEIGHTS[k % 3] for k in range(len(sizes))]
    got = mixing.water_fill(sizes, weights)
    assert got == pytest.approx(slow_fill(sizes, weights, 3))
    assert sum(got) == pytest.approx(sum(sizes))


def test_targets_are_met_and_reruns_agree(spark):
    rows = [(k, f"s{k % 4}" if k % 5 else None, "w " * (k % 37), 1) for k in range(400)] + [(7, "s1", "w w", 1)] * 3 + [(None, "s2", "a b c", 1), (500, "s9", None, 1), (501, "s9", "", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string, size int")
    one = sorted(map(str, mixing.mix(docs).collect()))
    got = mixing.mix(docs.repartition(3)).collect()
    assert sorted(map(str, got)) == one and len(got) == len(rows)
    assert all(0 <= r.taken <= 3 * r["size"] for r in got)
    for source in {(r.source_size, r.target) for r in got}:  # sizes differ from source to source
        assert abs(sum(r.taken for r in got if (r.source_size, r.target) == source) - source[1]) <= 1
    assert mixing.mix(docs.limit(0)).count() == 0


def test_repeat_takes_what_was_planned(spark):
    docs = spark.createDataFrame([(k, f"s{k % 3}", " ".join(f"w{k}_{j}" for j in range(k % 9))) for k in range(90)], "doc_id long, source string, text string")
    plan = mixing.mix(docs)
    words = {}
    for r in mixing.repeat(docs, plan).collect():
        words[r.doc_id] = words.get(r.doc_id, 0) + len(r.text.split())
    assert all(words.get(r.doc_id, 0) == r.taken for r in plan.collect())


def test_targets_by_rounds_are_those_of_the_driver(spark):
    from pyspark.sql import functions as F

    rows = [(f"s{k * 7919 % 301:03d}" if k % 50 else None, (k * k) % 97 + (5000 if k % 101 == 0 else 0)) for k in range(900)] + [("é", 3), ("\U0001f600", 4), ("z", 0)]
    sized = spark.createDataFrame(rows, "source string, size long")
    one = mixing.targets_of(sized, "source", "size", mixing.WEIGHTS, 3).orderBy(F.col("_src")).collect()
    two = mixing.targets_of(sized, "source", "size", mixing.WEIGHTS, 3, on_driver=0).orderBy(F.col("_src")).collect()
    assert one == two and any(r.target == 3 * r.source_size for r in one if r.source_size)
    assert mixing.targets_of(sized.limit(0), "source", "size", mixing.WEIGHTS, 3, on_driver=-1).count() == 0


def test_repeat_keeps_columns_of_clashing_names(spark):
    docs = spark.createDataFrame([(1, "a", "x y z", 4, 5), (2, None, None, 4, 5)], "doc_id long, source string, text string, _key int, _whole int")
    got = mixing.repeat(docs, mixing.mix(docs)).collect()
    assert {(r._key, r._whole) for r in got} == {(4, 5)}
