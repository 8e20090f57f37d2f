"""Alignment of distinct form pairs, costs learned from them, correspondences and presence.

Pairs are aligned once whatever their number of sites; the cost table is bounded by the alphabet
and travels in the closure. A round is one Arrow pass over the distinct pairs and one small
aggregation; the written result of a round is the input of the next.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F, types as T

from copartite.functions.alignment import GAP, Aligner, Costs, named
from copartite.operators.material import segment
from copartite.storage import materialise, release

STEPS = "array<struct<pos:int,ref:string,var:string,cost:double>>"
ALPHABET = 2000


def allowed_pairs(compatible: DataFrame | None) -> dict[tuple[str, str], bool] | None:
    """The compatibility table as a small map; at most ALPHABET symbols."""
    if compatible is None:
        return None
    rows = compatible.where("allowed").limit(ALPHABET**2 + 1).collect()
    if len(rows) > ALPHABET**2:
        raise ValueError("the alphabet is too large for a cost table")
    return {(named(r["ref"]), named(r["var"])): True for r in rows}


def _codes(column) -> tuple[list[str], list[np.ndarray], list[np.ndarray]]:
    """Letters, and for each of some list columns the codes of its segments and the number in each row."""
    lengths = [pc.fill_null(pc.list_value_length(c), 0).to_numpy(zero_copy_only=False).astype(np.int64) for c in column]
    flat = [c.flatten().cast(pa.string()) for c in column]
    coded = pa.concat_arrays(flat).dictionary_encode()
    codes = coded.indices.to_numpy().astype(np.int64)
    return coded.dictionary.to_pylist(), np.split(codes, np.cumsum([len(f) for f in flat])[:-1]), lengths


def _path_hashes(names: list[str], found) -> np.ndarray:
    """A 64-bit fingerprint of the steps of each pair, the same wherever it is aligned."""
    marks = np.array([int.from_bytes(hashlib.blake2b(x.encode(), digest_size=8).digest(), "big") for x in names], np.uint64)
    size = np.diff(found.offsets)
    place = np.arange(len(found.ref)) - np.repeat(found.offsets[:-1], size)
    power = np.cumprod(np.full(int(size.max(initial=0)) + 1, np.uint64(0x9E3779B97F4A7C15)))
    steps = (marks[found.ref] * np.uint64(0xD6E8FEB86659FD93) + marks[found.var] ^ np.uint64(0xA24BAED4963EE407)) * power[place]
    sums = np.concatenate(([np.uint64(0)], np.cumsum(steps, dtype=np.uint64)))
    return (sums[found.offsets[1:]] - sums[found.offsets[:-1]]).view(np.int64)


def align(pairs: DataFrame, costs: Costs | None = None, symbols: list[str] | None = None) -> DataFrame:
    """pairs (with ref, var as strings) and cost, n_optima, steps, hash of their alignment.

    A null form aligns as an empty one. All columns of pairs pass through, so nothing is joined back.
    """
    aligner = Aligner(costs or Costs())
    kept = pairs.columns

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 5000):
                part = batch.slice(i, 5000)
                letters, sides, lengths = _codes([part.column(len(kept)), part.column(len(kept) + 1)])
                found = aligner.align_flat(letters, *sides, *lengths)
                names = [GAP, *map(named, letters)]
                symbols = pa.array(names, pa.string())
                place = np.arange(len(found.ref)) - np.repeat(found.offsets[:-1], np.diff(found.offsets))
                steps = pa.StructArray.from_arrays([pa.array(place, pa.int32()), symbols.take(pa.array(found.ref)), symbols.take(pa.array(found.var)), pa.array(found.step)], ["pos", "ref", "var", "cost"])
                made = [pa.array(found.cost), pa.array(found.ways), pa.ListArray.from_arrays(pa.array(found.offsets, pa.int32()), steps), pa.array(_path_hashes(names, found))]
                yield pa.RecordBatch.from_arrays([*part.columns[: len(kept)], *made], [*kept, "cost", "n_optima", "steps", "hash"])

    own = pairs.select(*kept, *(segment(F.coalesce(F.col(c), F.lit("")), symbols).alias(f"_{c}") for c in ("ref", "var")))
    made = T.StructType.fromDDL(f"cost double, n_optima long, steps {STEPS}, hash long")
    return own.mapInArrow(run, T.StructType([*pairs.schema.fields, *made.fields]))


def expected_counts(pairs: DataFrame, costs: Costs | None = None, symbols: list[str] | None = None) -> DataFrame:
    """ref, var, n: segment pairs over all optimal alignments, each of q counted 1/q, times weight."""
    aligner = Aligner(costs or Costs())

    def run(batches):
        for batch in batches:
            total: dict[tuple[str, str], float] = {}
            found = aligner.align(list(zip(*([x or [] for x in batch.column(c).to_pylist()] for c in (1, 2)), strict=True)), fractional=True)
            for w, (_, _, shares) in zip(batch.column(0).to_pylist(), found, strict=True):
                for a, b, x in shares:
                    total[a, b] = total.get((a, b), 0.0) + w * x
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in total], pa.string()), pa.array([k[1] for k in total], pa.string()), pa.array(list(total.values()), pa.float64())], ["ref", "var", "n"])

    cut = pairs.select(F.col("weight").cast("double").alias("weight"), *(segment(F.coalesce(F.col(c), F.lit("")), symbols).alias(c) for c in ("ref", "var")))
    return cut.mapInArrow(run, "ref string, var string, n double").groupBy("ref", "var").agg(F.sum("n").alias("n"))


def step_counts(aligned: DataFrame) -> DataFrame:
    """ref, var, n: how often segments stand opposite each other, weighted."""
    return aligned.select("weight", F.explode("steps").alias("x")).groupBy(F.col("x.ref").alias("ref"), F.col("x.var").alias("var")).agg(F.sum("weight").alias("n"))


def pmi_table(counts: DataFrame, identity: str = "include", symmetric: bool = True) -> DataFrame:
    """ref, var, n, pmi (log base 2) of counted segment pairs; a gap counts as a segment.

    p(x, y) is the pair's share of all positions, p(x) the segment's share of both ends. With
    symmetric, both directions are pooled first.
    """
    if identity == "exclude":
        counts = counts.where("ref <> var")
    if symmetric:
        flipped = counts.select(F.col("var").alias("ref"), F.col("ref").alias("var"), "n")
        counts = counts.unionByName(flipped).groupBy("ref", "var").agg((F.sum("n") / 2).alias("n"))
    ends = counts.select(F.col("ref").alias("x"), "n").unionByName(counts.select(F.col("var").alias("x"), "n")).groupBy("x").agg(F.sum("n").alias("m"))
    total = counts.agg(F.sum("n").alias("total"))
    a, b = ends.select(F.col("x").alias("ref"), F.col("m").alias("ma")), ends.select(F.col("x").alias("var"), F.col("m").alias("mb"))
    pmi = F.log2(F.col("n") / F.col("total") / ((F.col("ma") / (2 * F.col("total"))) * (F.col("mb") / (2 * F.col("total")))))
    return counts.join(a, "ref").join(b, "var").join(F.broadcast(total)).select("ref", "var", "n", pmi.alias("pmi"))


def pmi_to_cost(pmi: DataFrame, rescale: bool = False) -> DataFrame:
    """ref, var, n, pmi, cost: the largest pmi less the own, 0 for a segment and itself; rescaled to [0, 1] if asked."""
    top = pmi.agg(F.max("pmi").alias("top"), F.min("pmi").alias("low"))
    cost = F.col("top") - F.col("pmi")
    if rescale:
        cost = cost / F.when(F.col("top") > F.col("low"), F.col("top") - F.col("low")).otherwise(1.0)
    return pmi.join(F.broadcast(top)).select("ref", "var", "n", "pmi", F.when(F.col("ref") == F.col("var"), 0.0).otherwise(cost).alias("cost"))


def learned_costs(table: DataFrame, allowed: dict | None) -> Costs:
    """A cost table to align with; a pair that was never seen costs the most."""
    rows = table.limit(ALPHABET**2 + 1).collect()
    if len(rows) > ALPHABET**2:
        raise ValueError("the alphabet is too large for a cost table")
    most = max((r["cost"] for r in rows), default=1.0)
    return Costs({(r["ref"], r["var"]): round(r["cost"], 9) for r in rows}, most, most, allowed)


@dataclass
class LearnedAlignment:
    """The alignments, the cost table, and (round, changed, total_cost) of every round."""

    aligned: DataFrame
    table: DataFrame | None
    costs: Costs
    history: list[tuple[int, int, float]]
    converged: bool
    period: int


def fit_alignment(pairs: DataFrame, compatible: DataFrame | None = None, max_rounds: int = 50, identity: str = "include", symmetric: bool = True, ties: str = "first", constrain_all_rounds: bool = True, damping: float = 0.0, tolerance: float = 0.0, symbols: list[str] | None = None) -> LearnedAlignment:
    """Align, learn costs from the alignments, and repeat until no alignment changes.

    max_rounds=0 without compatible is the plain algorithm. If a whole state recurs, the rounds
    cycle: the loop stops and reports the period. damping mixes old costs into new ones.
    """
    spark = pairs.sparkSession
    pairs, pairs_path = materialise(pairs, "pairs")
    allowed = allowed_pairs(compatible)
    costs, table = Costs(allowed=allowed), None
    aligned, path = materialise(align(pairs, costs, symbols), "aligned")
    history: list[tuple[int, int, float]] = []
    seen: dict[int, int] = {}

    def state(a: DataFrame, changed: str) -> tuple[int, int, float]:
        row = a.agg(F.bit_xor(F.xxhash64("ref", "var", "hash")).alias("h"), F.sum(F.col("cost") * F.col("weight")).alias("c"), F.count_if(F.expr(changed)).alias("n")).first()
        return row["h"] or 0, row["n"], row["c"] or 0.0

    mark, n, _ = state(aligned, "true")
    seen[mark] = 0
    for turn in range(1, max_rounds + 1):
        counts = step_counts(aligned) if ties == "first" else expected_counts(pairs, costs, symbols)
        table, _ = materialise(pmi_to_cost(pmi_table(counts, identity, symmetric)), "costs")
        new = learned_costs(table, allowed if constrain_all_rounds else None)
        if damping and costs.table:
            new.table = {k: round((1 - damping) * v + damping * costs.table.get(k, v), 9) for k, v in new.table.items()}
        costs = new
        # the former alignments are the input of the next round, so their hashes need no join
        before = aligned.select("pair_id", "ref", "var", "weight", F.col("hash").alias("before"))
        after, new_path = materialise(align(before, costs, symbols), "aligned")
        mark, changed, total = state(after, "hash <> before")
        history.append((turn, changed, total))
        release(spark, path)
        aligned, path = after.drop("before"), new_path
        if changed <= tolerance * n:
            return LearnedAlignment(aligned, table, costs, history, changed == 0, 0 if changed else 1)
        if mark in seen:
            return LearnedAlignment(aligned, table, costs, history, False, turn - seen[mark])
        seen[mark] = turn
    return LearnedAlignment(aligned, table, costs, history, max_rounds == 0, 0)


def correspondences(pairs: DataFrame, aligned: DataFrame, include_identity: bool = False) -> DataFrame:
    """site, item, pos, ref, var of every aligned position, for pairs (site, item, ref, var); a gap is '-', a segment '-' is '\\-'."""
    keyed = pairs.select("site", "item", F.col("ref").alias("_r"), F.col("var").alias("_v"))
    both = keyed.join(aligned.select("ref", "var", "steps"), F.col("_r").eqNullSafe(F.col("ref")) & F.col("_v").eqNullSafe(F.col("var")))
    out = both.select("site", "item", F.explode("steps").alias("x")).select("site", "item", "x.pos", "x.ref", "x.var")
    return out if include_identity else out.where("ref <> var")


def presence(tokens: DataFrame, least: int = 1, scope: str = "cell", weighting: str = "presence") -> DataFrame:
    """Edges (r: site, s: 'ref>var', w) of tokens; the default keeps every correspondence that occurs."""
    from copartite.operators.graph import threshold, weigh

    named = tokens.select(F.col("site").alias("r"), F.concat("ref", F.lit(">"), "var").alias("s"))
    if least <= 1 and weighting == "presence":
        return named.distinct().withColumn("w", F.lit(1.0))
    counted = named.groupBy("r", "s").agg(F.count(F.lit(1)).alias("n"))
    if least > 1:
        keep = threshold(counted, least, scope).select("r", "s")
        counted = counted.join(keep, ["r", "s"], "left_semi")
    return weigh(counted, weighting)


def reconstruct_reference(forms: DataFrame, min_share: float = 0.0) -> DataFrame:
    """item, form: per item, the commonest form's nearest to all, with each position's commonest segment.

    The medoid form (least summed distance to the item's distinct forms, weighted by sites) is
    aligned with each form; positions where a gap is commonest fall out.
    """
    counted = forms.groupBy("item", "form").agg(F.count(F.lit(1)).alias("n"))
    other = counted.select("item", F.col("form").alias("var"), F.col("n").alias("m"))
    sums = counted.join(other, "item").groupBy("item", "form").agg(F.sum(F.levenshtein("form", "var") * F.col("m")).alias("d"))
    medoid = sums.groupBy("item").agg(F.min(F.struct("d", "form")).alias("x")).select("item", F.col("x.form").alias("ref"))
    pairs = counted.join(medoid, "item").select("item", "ref", F.col("form").alias("var"), "n")
    aligned = align(pairs.groupBy("ref", "var").agg(F.lit(1).alias("weight")).select(F.xxhash64("ref", "var").alias("pair_id"), "ref", "var", "weight"))
    steps = pairs.join(aligned.select("ref", "var", "steps"), ["ref", "var"]).select("item", "n", "steps")
    kept = steps.select("item", "n", F.explode(F.expr("filter(steps, x -> x.ref <> '-')")).alias("x"), F.col("steps"))
    place = F.expr(f"size(filter(steps, y -> y.ref <> '{GAP}' AND y.pos < x.pos))")
    votes = kept.select("item", place.alias("place"), F.col("x.var").alias("var"), "n").groupBy("item", "place", "var").agg(F.sum("n").alias("n"))
    total = votes.groupBy("item", "place").agg(F.sum("n").alias("total"), F.min(F.struct((-F.col("n")).alias("n"), "var")).alias("best"))
    chosen = total.where(-F.col("best.n") >= F.col("total") * min_share).where(F.col("best.var") != GAP).groupBy("item").agg(F.array_sort(F.collect_list(F.struct("place", F.col("best.var").alias("v")))).alias("a"))
    return chosen.select("item", F.array_join(F.transform("a", lambda x: x["v"]), "").alias("form"))
