"""Alignment kernel: worked pairs, brute force, invariants, learned costs."""

import itertools
import random

import pytest
from hypothesis import given, settings, strategies as st

from pyspark.sql import functions as F

from copartite.functions.alignment import GAP, Aligner, Costs
from copartite.operators import align, material
from copartite.plans import workloads as work

VOWELS, SEMI, SYLLABIC = set("aeiouəɛıɵ"), set("jw"), set("mnŋɴlr")


def allowed(syllabic):
    letters = VOWELS | SEMI | SYLLABIC | set("bdfghkpstvxzʔtq")
    ok = {}
    for a, b in itertools.product(letters, repeat=2):
        va, vb = a in VOWELS, b in VOWELS
        if va == vb or a in SEMI or b in SEMI or (syllabic and ((a in SYLLABIC and vb) or (b in SYLLABIC and va))):
            ok[a, b] = True
    return ok


PAIRS = [
    ("lɛıkən", "likhɵn", (4, 5), (4, 2), (4, 2)),
    ("zexə", "sizə", (3, 1), (3, 1), (3, 1)),
    ("xelt", "jilt", (2, 1), (2, 1), (2, 1)),
    ("dor", "trux", (4, 6), (4, 3), (4, 5)),
    ("tarwə", "tarəf", (2, 2), (2, 1), (2, 1)),
    ("strepə", "strepm", (1, 1), (2, 2), (1, 1)),
    ("af", "ʔof", (2, 2), (2, 1), (2, 1)),
    ("", "ab", (2, 1), (2, 1), (2, 1)),
    ("a", "b", (1, 1), (2, 2), (2, 2)),
]


@pytest.mark.parametrize(("ref", "var", "free", "restricted", "syllabic"), PAIRS)
def test_worked_pairs(ref, var, free, restricted, syllabic):
    for costs, expected in ((None, free), (allowed(False), restricted), (allowed(True), syllabic)):
        cost, ways, steps = Aligner(Costs(allowed=costs)).align([(list(ref), list(var))])[0]
        assert (cost, ways) == expected
        assert "".join(a for a, _, _ in steps if a != GAP) == ref
        assert "".join(b for _, b, _ in steps if b != GAP) == var
        assert sum(c for _, _, c in steps) == cost
        assert (GAP, GAP) not in {(a, b) for a, b, _ in steps}


def every_alignment(a, b):
    if not a and not b:
        yield []
    if a and b:
        yield from ([(a[0], b[0]), *x] for x in every_alignment(a[1:], b[1:]))
    if a:
        yield from ([(a[0], GAP), *x] for x in every_alignment(a[1:], b))
    if b:
        yield from ([(GAP, b[0]), *x] for x in every_alignment(a, b[1:]))


@settings(max_examples=40, deadline=None)
@given(st.text("abcd", max_size=4), st.text("abcd", max_size=4), st.integers(0, 3))
def test_against_all_alignments(a, b, seed):
    draw = random.Random(seed)
    table = {(x, y): draw.randint(1, 3) for x in "abcd-" for y in "abcd-" if x != y}
    costs = Costs(table)
    paths = [(sum(costs.of(x, y) for x, y in p), p) for p in every_alignment(a, b)]
    best = min(c for c, _ in paths)
    cost, ways, _ = Aligner(costs).align([(list(a), list(b))])[0]
    assert cost == best
    assert ways == sum(c == best for c, _ in paths)
    shares = {(x, y): s for x, y, s in Aligner(costs).align([(list(a), list(b))], fractional=True)[0][2]}
    expected = {}
    for c, p in paths:
        if c == best:
            for x, y in p:
                expected[x, y] = expected.get((x, y), 0) + 1 / ways
    assert shares.keys() == expected.keys()
    assert all(abs(shares[k] - expected[k]) < 1e-9 for k in shares)


def test_segments_and_marks(spark):
    df = spark.createDataFrame([("éa", "tʃa"), (None, "")], "a string, b string")
    rows = df.select(material.segment(df.a).alias("a"), material.segment(df.b, ["tʃ"]).alias("b"), material.strip_marks(df.a).alias("c")).collect()
    assert rows[0]["a"] == ["é", "a"] and rows[0]["b"] == ["tʃ", "a"] and rows[0]["c"] == "ea"
    assert rows[1]["a"] is None and rows[1]["b"] == []


def test_learned_costs_cycle_and_presence(spark, medium):
    pairs = material.pair_with_reference(work.rank_slot_forms(spark, medium), work.REFERENCE)
    distinct = material.distinct_pairs(pairs)
    compatible = material.compatibility(material.segment_classes(spark, work.VOWELS, work.CONSONANTS, work.SEMIVOWELS))
    found = align.fit_alignment(distinct, compatible)
    assert [h[1] for h in found.history] == [456, 67, 28, 15, 6, 3, 1, 1]
    assert not found.converged and found.period == 2
    edges = align.presence(align.correspondences(pairs, found.aligned))
    assert (edges.select("r").distinct().count(), edges.select("s").distinct().count(), edges.count()) == (79, 309, 4939)


def test_a_fixed_point_is_reported(spark):
    pairs = spark.createDataFrame([(1, "kas", "kes", 3), (2, "ok", "ox", 1), (3, None, "a", 1), (4, "", "", 1)], "pair_id long, ref string, var string, weight long")
    found = align.fit_alignment(pairs)
    assert found.converged and found.history[-1][1] == 0


def test_thresholds_and_weights(spark):
    tokens = spark.createDataFrame([("a", "i1", 0, "k", "x"), ("a", "i2", 0, "k", "x"), ("b", "i1", 0, "k", "x"), ("b", "i1", 1, "o", "u")], "site string, item string, pos int, ref string, var string")
    assert align.presence(tokens).count() == 3
    assert [r["r"] for r in align.presence(tokens, 2).collect()] == ["a"]
    assert {r["s"] for r in align.presence(tokens, 3, "column").collect()} == {"k>x"}
    assert {r["w"] for r in align.presence(tokens, weighting="count").collect()} == {1.0, 2.0}


def test_reconstruction_takes_the_majority(spark):
    forms = spark.createDataFrame([("a", "1", "kat"), ("b", "1", "kat"), ("c", "1", "kas"), ("d", "1", "kaat")], "site string, item string, form string")
    assert align.reconstruct_reference(forms).collect()[0]["form"] == "kat"


def test_the_gap_mark_is_a_segment_like_others():
    aligner = Aligner(Costs())
    cost, _, steps = aligner.align([(list("a-b"), list("ab"))])[0]
    assert cost == 1 and [x[:2] for x in steps] == [("a", "a"), ("\\-", GAP), ("b", "b")]
    assert [x[0] for x in aligner.align([(["-"], ["-"]), ([], ["-"]), (["\\"], ["-"]), ([], [])])] == [0, 1, 1, 0]
    learned = Aligner(Costs({("\\-", "b"): 0.25, (GAP, "b"): 5.0}))
    assert learned.align([(["-"], ["b"])])[0][0] == 0.25


def test_forms_too_long_are_an_error():
    with pytest.raises(ValueError, match="cells"):
        Aligner(Costs()).align([(["a"] * 8000, ["b"] * 8000)])


def test_a_cost_table_too_large_is_an_error(spark, monkeypatch):
    monkeypatch.setattr(align, "ALPHABET", 1)
    with pytest.raises(ValueError, match="alphabet"):
        align.learned_costs(spark.createDataFrame([("a", "b", 1.0), ("b", "a", 1.0)], "ref string, var string, cost double"), None)


def test_columns_pass_through_alignment(spark):
    pairs = spark.createDataFrame([(7, "kas", "kes", "x"), (7, None, "", "y")], "steps_of long, ref string, var string, site string")
    rows = align.align(pairs).collect()
    assert [(r["steps_of"], r["ref"], r["site"], r["cost"], len(r["steps"])) for r in rows] == [(7, "kas", "x", 1.0, 3), (7, None, "y", 0.0, 0)]
    both = align.correspondences(pairs.select("site", F.lit("i").alias("item"), "ref", "var"), align.align(pairs.select("ref", "var")), include_identity=True)
    assert both.count() == 3
