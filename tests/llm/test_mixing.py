import random

import pytest

from graftwood.llm import mixing


def shared_out(sizes, weights=(5, 2, 1), share=1.5, most=2):
    """Targets by handing on excess, round by round."""
    order = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    left, full, total = dict(sizes), {}, share * sum(sizes.values())
    while left:
        rest, w = total - sum(full.values()), sum(weight[s] for s in left)
        over = [s for s in left if rest * weight[s] / w > most * sizes[s]]
        if not over:
            return full | {s: rest * weight[s] / w for s in left}
        for s in over:
            full[s] = most * left.pop(s)
    return full


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(3)
    out = []
    for i in range(900):
        source = rng.choice(["a", "a", "a", "b", "c", None, "é", "z", "B"])
        out.append((i, " ".join(["w"] * rng.randint(0, 60)) if rng.random() > 0.05 else None, source, "x"))
    return out + out[:5]


def test_targets_and_words(spark, rows):
    got = mixing.pareto_mix(spark.createDataFrame(rows, "doc_id long, text string, source string, size string")).collect()
    sizes = {}
    for _, text, source, _ in rows:
        sizes[source] = sizes.get(source, 0) + (text or "").count("w")
    want = shared_out(sizes)
    assert len(got) == len(rows)
    by_size = {sizes[s]: s for s in sizes}
    taken = {}
    for r in got:
        source = by_size[r.source_size]
        assert r.target == pytest.approx(want[source])
        assert 0 <= r.taken <= 2 * r.size and r.taken == r.copies * r.size
        taken[source] = taken.get(source, 0) + r.taken
    for s in sizes:
        assert abs(taken[s] - want[s]) <= 60
    again = mixing.pareto_mix(spark.createDataFrame(rows[::-1], "doc_id long, text string, source string, size string")).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, again))


def test_unequal_probabilities(spark):
    rows = [(i, "w " * 10, "s", 3.0 if i % 2 else 1.0) for i in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, w double")
    got = mixing.pareto_mix(df, weights=(1,), share=0.5, weight_col="w").collect()
    taken = {0: 0, 1: 0}
    for r in got:
        taken[r.doc_id % 2] += r.taken
    assert abs(sum(taken.values()) - 2000) <= 10
    assert 2.2 < taken[1] / taken[0] < 4


def test_mix_repeats_rows_and_keeps_columns(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, size string")
    out = mixing.mix_documents(df)
    assert out.columns == df.columns
    assert out.count() == sum(r.copies for r in mixing.pareto_mix(df).collect())
    assert mixing.mix_documents(df.filter("false")).count() == 0
