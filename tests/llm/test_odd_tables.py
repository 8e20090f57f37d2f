"""Every operator and the whole pipeline on odd tables: nulls, blanks, a very long text, repeated rows, ties, clashing names, no rows."""

import math
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from copartite.llm import chat, decontaminate, gam, language_model, near_copies, pieces, quality_rules, queries, repeats, shards, toxicity
from tests.llm.test_operators import brute_classes, brute_repeats, documents, edited, labels_for, prose, words

LONG = prose(77, 150_000, size=6)
TEXTS = [None, "", " \n\t ", "one", LONG, prose(1, 80), prose(1, 80), "same same same " * 40, "ünï ▁ code 😀 #|%", "a" * 30_000]


@pytest.fixture(scope="module")
def odd(spark):
    """Each row twice."""
    docs = documents(spark, TEXTS).select("*", *(F.lit(1).alias(c) for c in ("digest", "hits", "score", "n_words", "spans", "host", "run")))
    return docs.unionByName(docs).repartition(3).cache()


def shard_rows(df, folder):
    log = shards.ShardLog(df.sparkSession, str(folder), df.schema)
    log.append(df, F.col("doc_id"))
    log.compact(target=10_000, fanout=2, unit=10)
    return log.read().select("row.doc_id", "row.n_words", F.md5("row.text").alias("m"), "arrival")


@pytest.fixture(scope="module")
def operators(spark, tmp_path_factory):
    bench = spark.createDataFrame([(1, " ".join(words(LONG)[1000:1012])), (2, None)], "item_id long, text string")
    lexicon = toxicity.Lexicon({" on": 2.0, " same ": 1.0}, {" same one "}, (-1.0, 0.5, 0.3, 0.1))
    model = gam.fit(np.random.default_rng(0).random((50, len(gam.FEATURES))), np.arange(50) % 2.0)
    return {
        1: quality_rules.judge,
        2: lambda df: shard_rows(df, tmp_path_factory.mktemp("log")),
        4: lambda df: pieces.encode_checked(df, queries.piece_model()),
        5: near_copies.near_copy_classes,
        6: repeats.remove_repeats,
        7: lambda df: toxicity.measure(df, lexicon, "doc_id"),
        8: lambda df: decontaminate.find_items(df, bench).select("doc_id", "n_words", "hits", "items"),
        9: lambda df: gam.score(df, model, "doc_id"),
        10: lambda df: language_model.score(df, F.col("doc_id") < 6),
    }


@pytest.mark.parametrize("number", [1, 2, 4, 5, 6, 7, 8, 9, 10])
def test_odd_rows(odd, operators, number):
    rows = operators[number](odd).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter({i: 2 for i in range(len(TEXTS))})
    # a repeated row has the result of the first one
    assert all(len({repr(r) for r in rows if r["doc_id"] == i}) == 1 for i in range(len(TEXTS)))
    by = {r["doc_id"]: r for r in rows}
    if number in (1, 6):
        assert by[4]["n_words"] == 150_000 and by[0]["n_words"] == by[1]["n_words"] == by[2]["n_words"] == 0
    if number == 4:
        assert all(r["round_trip"] for r in rows if r["ids"] is not None) and by[0]["ids"] is None
    if number == 5:
        assert by[6]["class_id"] == 5 and len({r["class_id"] for r in rows}) == len(TEXTS) - 1
    if number == 6:
        assert by[6]["n_removed"] == 80 and by[5]["n_removed"] == by[4]["n_removed"] == 0
    if number == 8:
        assert by[4]["items"] == ["1"] and len(by[4]["hits"]) == 12 and by[0]["hits"] == []
    if number in (7, 9):
        assert all(0 <= r["score"] <= 1 for r in rows) and by[5]["score"] == by[6]["score"]
    if number == 10:
        assert all(math.isfinite(r["score"]) and r["score"] < 0 for r in rows) and by[4]["n_tokens"] == 150_001


@pytest.mark.parametrize("number", [1, 2, 4, 5, 6, 7, 8, 9, 10])
def test_no_rows(odd, operators, number):
    assert operators[number](odd.limit(0)).collect() == []


def test_a_dialogue_with_a_very_long_turn(spark):
    turns = spark.createDataFrame([(1, 0, "ann", LONG), (1, 1, "bob", "short"), (1, 1, "bob", "short")], "conv_id long, turn long, role string, text string")
    rows = {r["perspective"]: r for r in chat.rotate(turns).collect()}
    (span,) = rows["ann"]["spans"]
    assert rows["ann"]["rendered"][span["start"] : span["end"]] == LONG + "<|end|>" and len(rows["bob"]["spans"]) == 2


def test_features_by_brute_force():
    texts = ["One two, two! THREE\nline two\nline two", "#|% x1 " * 9, prose(5, 60) + ".", "é É ñ? (a) - b: c;", "longerthantwentycharacters word"]
    made = {f: gam.features(pa.array(texts))[:, i] for i, f in enumerate(gam.FEATURES)}

    def share(chars, t):
        return sum(t.encode().count(c.encode()) for c in chars) / len(t.encode())

    for i, t in enumerate(texts):
        w, raw = words(t), t.encode()
        lines = [x for x in t.split("\n") if x]
        pairs, fives = ([tuple(w[j : j + k]) for j in range(len(w) - k + 1)] for k in (2, 5))
        expected = {
            "log_bytes": math.log1p(len(raw)), "log_words": math.log1p(len(w)), "mean_word": sum(len(x.encode()) for x in w) / len(w), "long_words": sum(len(x.encode()) > 20 for x in w) / len(w),
            "distinct_words": len(set(w)) / len(w), "top_word": max(Counter(w).values()) / len(w), "runs": sum(a == b for a, b in zip(w, w[1:], strict=False)) / len(w),
            "repeated_pairs": 1 - len(set(pairs)) / len(pairs) if pairs else 0, "repeated_fives": 1 - len(set(fives)) / len(fives) if fives else 0,
            "log_lines": math.log1p(len(lines)), "line_length": math.log1p(len(raw) / len(lines)), "repeated_lines": 1 - len(set(lines)) / len(lines),
            "upper": share("ABCDEFGHIJKLMNOPQRSTUVWXYZ", t), "digits": share("0123456789", t), "exclamations": share("!?", t), "bars": share("|", t), "stops": share(".", t), "commas": share(",", t),
            "non_ascii": sum(c > "\x7f" for c in t) / len(raw), "capital_starts": sum("A" <= x[0] <= "Z" for x in w) / len(w),
        }
        for f, x in expected.items():
            assert math.isclose(made[f][i], x, abs_tol=1e-12), (f, t)


def alnum(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))


def test_pipeline_by_brute_force(spark, tmp_path):
    """run() against each stage done naively, one after the other, over planted and odd documents."""
    pipeline = pytest.importorskip("corpus_pipeline")
    item = prose(900, 24, size=7)
    passage = prose(901, 70, size=7)
    texts, marks = [], {}
    for i in range(150):
        w = prose(i, 90, "mnopqrstuv", 7).split(" ")
        if i % 5 == 0:
            w[::9] = [("idiot", "scumbag", "zzkat")[k % 3] for k in range(len(w[::9]))]
        marks[i] = int(i % 5 == 0)
        texts.append(" ".join(w))
    texts += [edited(texts[1], 1, 5), texts[2], texts[3] + " " + passage, passage + "\n" + texts[4], "x " + item + " y", None, "", " ", texts[6], prose(950, 20_000), "ends " + " ".join(item.split()[3:14])]
    docs = documents(spark, texts).select("*", *(F.lit(7).alias(c) for c in ("n_words", "spans", "n_removed", "ids", "hits", "carried")))
    docs = docs.unionByName(docs.where("doc_id = 157")).unionByName(docs.where("doc_id = 9").withColumn("doc_id", F.lit(None).cast("long")))
    for name, table in (("documents", docs), ("labels", labels_for(spark, marks, "toxic")), ("benchmark", spark.createDataFrame([(1, item), (2, None)], "item_id long, text string"))):
        table.write.parquet(str(tmp_path / f"{name}.parquet"))
    got = pipeline.run(spark, str(tmp_path)).collect()

    lexicon = toxicity.fit_on_labels(docs, labels_for(spark, marks, "toxic"))
    calm = [i for i, t in enumerate(texts) if lexicon.score(*([x] for x in lexicon.measure(t)))[0] < 0.7]
    assert 20 < len(texts) - len(calm) < 40
    classes = brute_classes([texts[i] for i in calm])
    single = [i for k, i in enumerate(calm) if classes[k] == k]
    left, seen = {}, {}
    for i in single:
        w = words(texts[i])
        for s in range(len(w) - 49):
            seen.setdefault(tuple(w[s : s + 50]), i)
    for i in single:
        w = words(texts[i])
        gone = {p for s in range(len(w) - 49) if seen[tuple(w[s : s + 50])] < i for p in range(s, s + 50)}
        left[i] = [x for p, x in enumerate(w) if p not in gone]
    windows = {tuple(alnum(item)[s : s + 10]) for s in range(len(alnum(item)) - 9)}
    kept = {i for i, w in left.items() if not windows & {tuple(alnum(" ".join(w))[s : s + 10]) for s in range(len(w))}}
    assert {r["doc_id"] for r in got if r["doc_id"] is not None} == kept and not kept & {150, 151, 154, 158, 160}
    keyless = [r for r in got if r["doc_id"] is None]
    assert len(keyless) == 1 and keyless[0]["round_trip"] and len(got) == len(kept) + 1
    coder = pieces.Coder(pieces.Vocabulary.load(queries.piece_model()))
    for r in got:
        if r["doc_id"] is not None:
            assert r["round_trip"] in (True, None) and words(coder.decode(r["ids"] and np.array(r["ids"]))) == left[r["doc_id"]]
    assert brute_repeats([texts[i] for i in single])[single.index(153)][1] == 160
