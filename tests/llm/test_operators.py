"""Each operator against brute force or SQL on small fixtures with nulls, ties, repeats and clashes."""

import hashlib
import itertools
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F, types as T

from copartite.llm import chat, decontaminate, gam, language_model, near_copies, pieces, quality_rules, queries, repeats, shards, toxicity
from copartite.llm.labelled import fold_of
from tests.conftest import duck, same_rows

DOCS = "doc_id long, text string, lang string, source string, n_chars long, Key string, bucket int, w int, part string, shard string, arrival string"


def documents(spark, texts, sources=None):
    """Documents with extra columns whose names the operators use themselves."""
    rows = [(i, t, "en", (sources or ["a"] * len(texts))[i], len(t or ""), "k", 1, 2, "p", "s", "r") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def prose(seed, n, letters="abcdefgh", size=4):
    draw = random.Random(seed)
    return " ".join("".join(draw.choice(letters) for _ in range(draw.randint(1, size))) for _ in range(n))


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_queries_against_sql(spark, small, name):
    same_rows(queries.QUERIES[name](spark, small), duck(small, queries.ORACLES[name]))


def test_every_operator_has_a_query():
    assert sorted(int(q[2:].split("_")[0]) for q in queries.QUERIES) == list(range(1, 11))


# 1


def test_quality_measures_by_brute_force(spark):
    texts = [None, "", " \n ", "a b c d e f a b c d e x", prose(1, 300, "ab", 1), "one\none\n\none two#%\none", "Ünï códe " * 30, "x " * 5000]
    for row in quality_rules.measure(documents(spark, texts)).collect():
        t = texts[row["key"]] or ""
        w = words(t)
        grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        count = Counter(grams)
        covered = {p for i, g in enumerate(grams) if count[g] > 1 for p in range(i, i + 5)}
        lines = [x for x in t.split("\n") if words(x)]
        assert (row["n_words"], row["word_chars"], row["n_symbols"]) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t))
        assert (row["n_dup_lines"], row["n_repeat_words"]) == (len(lines) - len(set(lines)), len(covered))


def test_each_rule_judges_hosts_by_its_own_prior(spark):
    """Hosts that differ in one rule each; a host of one document is not judged by that one."""
    good, short, odd = prose(2, 60, size=8), "x y", " ".join(f"#{i}%$" for i in range(30)) + " " + prose(3, 60, size=8)
    texts = [good] * 200 + [short] * 30 + [good] * 10 + [odd] * 28 + [good] * 12 + [odd, good]
    sources = [f"fine{i % 10}" for i in range(200)] + ["short"] * 40 + ["odd"] * 40 + ["tiny", None]
    docs = documents(spark, [t + f" {i} word" if len(t) > 5 else t for i, t in enumerate(texts)], sources)
    rows = {r["doc_id"]: r for r in quality_rules.judge(docs).collect()}
    assert all(rows[i]["kept"] and rows[i]["host_rejected_by"] == "" for i in range(200))
    assert {rows[i]["host_rejected_by"] for i in range(200, 240)} == {"too_short,any"} and not any(rows[i]["kept"] for i in range(200, 280))
    assert {rows[i]["host_rejected_by"] for i in range(240, 280)} == {"symbols,any"} and not rows[240]["base_failed"]
    assert rows[280]["host_rate"] < 0.9 and rows[281]["kept"] and rows[281]["host_rejected_by"] == ""
    failures = quality_rules.rule_failures_by_host(quality_rules.measure(docs))
    found = {r["host"]: r for r in failures.collect()}
    assert (found["short"]["n_too_short"], found["odd"]["n_symbols"], found["odd"]["n_too_short"]) == (30, 28, 0)
    fitted = quality_rules.priors(failures, ["too_short", "symbols", "any"])
    for r, bad in (("too_short", 30), ("symbols", 29), ("any", 59)):
        n, h, m = 282, 14, bad / 282
        s = sum(x["n_docs"] * (x[f"n_{r}"] / x["n_docs"] - m) ** 2 for x in found.values())
        share = (s / (m * (1 - m)) - (h - 1)) / (n - sum(x["n_docs"] ** 2 for x in found.values()) / n - (h - 1))
        assert math.isclose(fitted[r][0], m) and math.isclose(fitted[r][1], max(1.0, 1 / share - 1), rel_tol=1e-9)
    assert quality_rules.judge(documents(spark, [])).count() == 0


def test_hosts_that_differ_by_chance_only_are_alike(spark):
    failures = spark.createDataFrame([(f"h{i}", 100, 10 + i % 3) for i in range(30)], "host string, n_docs long, n_any long")
    assert quality_rules.priors(failures, ["any"])["any"] == (11 / 100, 3000.0)


# 2


def test_shard_log_versions_and_compaction(spark, tmp_path):
    docs = documents(spark, [prose(i, 30) for i in range(60)] + [None])
    log = shards.ShardLog(spark, str(tmp_path / "log"), docs.schema)
    assert log.version() == 0 and log.read().count() == 0
    log.append(docs.where("doc_id < 30"), F.floor(F.col("doc_id") / 5))
    log.append(docs.where("doc_id >= 30"), F.floor(F.col("doc_id") / 5))
    before = sorted(r["row"]["doc_id"] for r in log.read().collect())
    small = log.manifest().count()
    assert log.compact(target=2000, fanout=4, unit=100) == 3
    after = log.read()
    assert sorted(r["row"]["doc_id"] for r in after.collect()) == before == list(range(61))
    assert log.manifest().select("shard").distinct().count() < small
    assert sorted(r["row"]["doc_id"] for r in log.read(1).collect()) == list(range(30))
    with pytest.raises(shards.VersionTaken):
        log.commit(log.manifest(), 2)
    assert log.version() == 3
    assert log.compact(target=2000, fanout=100, unit=100) == 3
    empty = shards.ShardLog(spark, str(tmp_path / "empty"), docs.schema)
    assert empty.append(docs.limit(0), F.lit(1)) == 1 and empty.compact() == 1


def test_runs_climb_and_rows_move_once_a_compaction(spark, tmp_path):
    docs = documents(spark, ["x" * 100] * 64 + [None] * 2)
    log = shards.ShardLog(spark, str(tmp_path / "log"), docs.schema)
    sizes = {"target": 1600, "fanout": 4, "unit": 100}
    for part in range(4):
        log.append(docs.where((F.col("doc_id") >= 4 * part) & (F.col("doc_id") < 4 * part + 4)), F.col("doc_id"))
        log.compact(**sizes)
        assert log.compact(**sizes) == log.version()
    runs = {(r["folder"], r["shard"]): r["n_bytes"] for r in log.manifest().groupBy("folder", "shard").agg(F.sum("n_bytes").alias("n_bytes")).collect()}
    assert sorted(runs.values()) == [1600] and log.version() == 8
    full = next(iter(runs))
    log.append(docs.where("doc_id >= 16"), F.col("doc_id"))
    version = log.compact(**sizes)
    after = {(r["folder"], r["shard"]): r["n_bytes"] for r in log.manifest().groupBy("folder", "shard").agg(F.sum("n_bytes").alias("n_bytes")).collect()}
    assert after[full] == 1600 and sorted(after.values()) == [0] + [1600] * 4 and log.compact(**sizes) == version
    assert sorted(r["row"]["doc_id"] for r in log.read().collect()) == list(range(66))


def test_shards_against_sql_at_small_sizes(spark, medium):
    sizes = {"of": 7, "target": 60_000, "fanout": 3, "unit": 2000}
    same_rows(shards.op2_shards(spark, medium, **sizes), duck(medium, shards.op2_sql(**sizes)))


def test_running_sums_in_two_levels(spark):
    runs = spark.range(10_000).select(F.col("id").alias("arrival"), (F.col("id") % 7 + 1).alias("n"), (F.col("id") % 3).alias("tier"))
    got = {r["arrival"]: r["before"] for r in shards.running_sum(runs, "tier", ["arrival"], "n").collect()}
    sums = defaultdict(int)
    for i in range(10_000):
        assert got[i] == sums[i % 3]
        sums[i % 3] += i % 7 + 1


# 3


def test_rotation_by_brute_force(spark):
    turns = [(1, 0, "system", "be nice"), (1, 1, "ann", "hi <|end|>"), (1, 2, "bob", None), (1, 3, None, "é"), (1, 3, None, "é"), (2, None, "ann", "x"), (3, 0, "system", "alone"), (None, 1, "ann", "y")]
    turns += [(4, i, ("ann", "bob")[i % 2], f"t{i}") for i in range(150)]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string").withColumn("part", F.lit("clash")).withColumn("place", F.lit(1))
    rows = {(r["conv_id"], r["part"], r["perspective"]): r for r in chat.rotate(df).collect()}
    assert {k[2] for k in rows if k[0] == 1} == {"ann", "bob", "unknown"} and not any(k[0] == 3 for k in rows)
    assert {k[1] for k in rows if k[0] == 4} == {0, 1, 2} and rows[4, 2, "bob"]["n_turns"] == 22
    ann = rows[1, 0, "ann"]
    assert ann["rendered"].startswith("<|start|>system\nbe nice<|end|>\n<|start|>assistant\nhi < |end|><|end|>\n<|start|>user name=bob\n<|end|>\n")
    assert [ann["rendered"][s["start"] : s["end"]] for s in ann["spans"]] == ["hi < |end|><|end|>"]
    assert [rows[1, 0, "unknown"]["rendered"][s["start"] : s["end"]] for s in rows[1, 0, "unknown"]["spans"]] == ["é<|end|>"] * 2
    assert (None, 0, "ann") in rows
    assert chat.rotate(df.limit(0)).count() == 0


# 4


@pytest.fixture(scope="module")
def coder():
    return pieces.Coder(pieces.Vocabulary.load(queries.piece_model()))


def every_segmentation(v, text):
    if not text:
        yield 0.0, ()
    for n in range(1, len(text) + 1):
        got = v.pieces.get(text[:n])
        step = (got[1], (got[0],)) if got else (v.unknown, tuple(v.bytes[b] for b in text[0].encode())) if n == 1 else None
        if step:
            yield from ((s + step[0], step[1] + ids) for s, ids in every_segmentation(v, text[n:]))


def test_viterbi_by_brute_force(coder):
    v = coder.v
    for text in ("▁the▁cat", "thing", "▁é😀a", "aaaa", "▁▁▁x", "\n▁then"):
        best = max(s for s, _ in every_segmentation(v, text))
        for ids in (list(v.stream([text])), list(v.stream(text)), [i for s in v.segments.findall(text) for i in v.stream([s])]):
            total = {i: s for i, s in v.pieces.values()}
            unknown = sum(i not in total for i in ids)
            if not unknown:
                assert sum(total[i] for i in ids) == best
            assert b"".join(v.decode[i] for i in ids).decode() == text.replace("▁", " ")


def test_streaming_equals_remembered_segments_and_round_trips(coder, medium):
    import pyarrow.parquet as pq

    texts = [t[:400] for t in pq.read_table(f"{medium}/documents.parquet").column("text").to_pylist()[:60]]
    for t in [*texts, "", " ", "  a\n\tb ", "x" * 5000, "literal ▁ mark", "\x00́ 😀<unk><s>", "<0x41>"]:
        ids = coder.encode(t)
        assert coder.decode(ids) == t
        if pieces.SPACE not in t and t:
            assert list(coder.v.stream([pieces.SPACE + t.replace(" ", pieces.SPACE)])) == ids.tolist()
    assert coder.encode(None) is None and coder.decode(None) is None


def test_streaming_commits_within_a_bounded_window(coder):
    lattice, whole, ids = pieces.Lattice(coder.v), "▁the▁quick▁brown▁fox" * 1500, []
    for at in range(0, len(whole), 100):
        ids += lattice.feed(whole[at : at + 100])
        assert len(lattice.text) <= 100 + 2 * coder.v.longest
    ids += lattice.feed("", final=True)
    assert ids == list(coder.v.stream([whole])) and lattice.commits >= 6000 and lattice.widest <= coder.v.longest


def test_streaming_windows_without_agreed_places():
    """A text in which a piece spans each boundary: commits come from back pointers that meet."""
    own = {"a": (0, -1.0), "b": (1, -1.5), "ab": (2, -1.2), "ba": (3, -2.1), "aba": (4, -2.6), "bb": (5, -2.9)}
    v = pieces.Vocabulary(own, [6] * 256, [p.encode() for p in own] + [b"?"])
    draw = random.Random(5)
    text = "".join(draw.choice("ab") for _ in range(4000))
    lattice = pieces.Lattice(v)
    ids = [i for c in text for i in lattice.feed(c)] + lattice.feed("", final=True)
    assert "".join(list(own)[i] for i in ids) == text and lattice.commits > 100 and lattice.widest < 60
    for k in range(0, 600, 12):
        best = max(every_segmentation(v, text[k : k + 12]))[0]
        assert math.isclose(sum(s for i in v.stream([text[k : k + 12]]) for j, s in own.values() if i == j), best)


def test_ties_take_the_longer_last_piece():
    own = {"a": (0, -1.0), "aa": (1, -2.0), "aaa": (2, -3.0)}
    v = pieces.Vocabulary(own, [3] * 256, [p.encode() for p in own] + [b"?"])
    assert list(v.stream(["aa"])) == [1] and list(v.stream(["aaa"])) == [2] and list(v.stream("aaaa")) == list(v.stream(["aaaa"])) == [0, 2]


def test_encode_and_decode_tables(spark):
    texts = ["the cat", None, "", "Ünï\ncode 😀"]
    docs = documents(spark, texts)
    back = {r["doc_id"]: r["text"] for r in pieces.decode(pieces.encode(docs, queries.piece_model()), queries.piece_model()).collect()}
    assert back == dict(enumerate(texts))
    rows = {r["doc_id"]: r for r in pieces.encode_checked(docs, queries.piece_model()).collect()}
    assert all(r["round_trip"] for r in rows.values()) and rows[1]["ids"] is None and rows[2]["n_tokens"] == 0


# 5


def runs(t):
    w = words(t)
    return Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else [])


def similarity(a, b):
    shared = sum((a & b).values())
    return shared / max(1, sum(a.values()) + sum(b.values()) - shared)


def brute_classes(texts):
    up = list(range(len(texts)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    sets = [runs(t) for t in texts]
    for i, j in itertools.combinations(range(len(texts)), 2):
        if texts[i] is not None and texts[j] is not None and (texts[i] == texts[j] or (sets[i] and sets[j] and similarity(sets[i], sets[j]) >= 0.8)):
            a, b = sorted((root(i), root(j)))
            up[b] = a
    return {i: root(i) for i in range(len(texts))}


def edited(text, k, seed):
    w, draw = text.split(" "), random.Random(seed)
    for _ in range(k):
        w[draw.randrange(len(w))] = f"new{draw.randrange(10**6)}"
    return " ".join(w)


def test_near_copies_by_brute_force(spark):
    base = [prose(s, 150, "abcdefghijkl", 7) for s in range(4)]
    texts = [None, None, "", "", "two words", "two words", "two  words", "  "]
    texts += [edited(base[0], k % 4, k) for k in range(60)]  # a group whose links cross the threshold
    texts += [edited(base[1], k, 100 + k) for k in range(1, 9)] + [base[2], base[2], base[3], base[3] + " tail"] + ["spam spam " * 40, "spam spam " * 41]
    got = {r["doc_id"]: r["class_id"] for r in near_copies.near_copy_classes(documents(spark, texts)).collect()}
    assert got == brute_classes(texts)
    kept = near_copies.keep_one(documents(spark, texts))
    assert {r["doc_id"] for r in kept.collect()} == set(got.values()) and kept.columns == documents(spark, texts).columns
    twice = documents(spark, texts).unionByName(documents(spark, texts))
    assert near_copies.keep_one(twice).count() == len(set(got.values()))
    assert near_copies.near_copy_classes(documents(spark, [])).count() == 0


def test_a_hot_bucket_is_dealt_to_cells(spark, monkeypatch):
    """Two groups that start alike share buckets; cells of a few texts give the classes of all pairs."""
    monkeypatch.setattr(near_copies, "CELL", 300)
    base = prose(7, 120, "abcdefghijkl", 7)
    texts = [edited(base, k % 9, 1000 + k) for k in range(80)]
    docs = documents(spark, texts)
    got = {r["doc_id"]: r["class_id"] for r in near_copies.near_copy_classes(docs, bands=40, rows=2).collect()}
    assert got == brute_classes(texts)


@pytest.mark.parametrize("order", [(0, 1), (1, 0)])
def test_a_link_survives_a_pair_just_below_the_threshold(order):
    """One member of the other class at 0.85, one at 0.7997: the true pair is passed on in either order."""
    import pyarrow as pa

    a = np.arange(1, 1001, dtype=np.uint64)
    true = np.concatenate((a[:919], np.arange(5000, 5081, dtype=np.uint64)))  # 919 / 1081
    decoy = np.concatenate((a[:889], np.arange(6000, 6112, dtype=np.uint64)))  # 889 / 1112 = 0.7995
    rows = [(1, 0, 0, 0, 9, 9, a), *[((1, 0, 0, 1, 1, 1, true), (1, 0, 0, 1, 2, 1, decoy))[i] for i in order]]
    kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64()]
    batch = pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], k) for c, k in enumerate(kinds)] + [pa.array([np.sort(r[6]).tobytes() for r in rows], pa.binary())], ["bucket", "s", "t", "side", "id", "class", "elements"])
    for split in ([batch], [batch.slice(i, 1) for i in range(3)]):
        assert [p for b in near_copies._close(split) for p in zip(*b.to_pydict().values(), strict=True)] == [(9, 1)]


def test_near_copies_of_rows_without_a_key(spark):
    rows = [(1, "a b c d e f"), (None, "a b c d e f"), (None, "other"), (2, None), (3, "a b c d e f"), (3, "unlike it")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((str(r["doc_id"]), str(r["class_id"])) for r in near_copies.near_copy_classes(docs.where("doc_id IS NULL OR doc_id < 3")).collect())
    assert got == [("1", "1"), ("2", "2"), ("None", "1"), ("None", "None")]
    kept = sorted((str(r["doc_id"]), str(r["text"])) for r in near_copies.keep_one(docs.where("doc_id = 3").unionByName(docs.where("doc_id = 3"))).collect())
    assert kept == [("3", "a b c d e f"), ("3", "unlike it")]


def test_signatures_estimate_weighted_similarity():
    import pyarrow as pa

    texts = ["a b c d e f g h " * 6, "a b c d e f g h " * 4 + "x y z q " * 3, prose(5, 400), edited(prose(5, 400), 12, 1)]
    doc, run, weight = near_copies.weighted_runs(pa.array(texts))
    sig = near_copies.signatures(doc, run, weight, len(texts), 2048)
    for i, j in ((0, 1), (2, 3), (0, 2)):
        j_true = similarity(runs(texts[i]), runs(texts[j]))
        assert abs((sig[i] == sig[j]).mean() - j_true) < 5 * math.sqrt(j_true * (1 - j_true) / 2048) + 1e-3


# 6


def brute_repeats(texts, n=50):
    first = {}
    for i, t in enumerate(texts):
        w = words(t)
        for s in range(len(w) - n + 1):
            first.setdefault(tuple(w[s : s + n]), i)
    out = []
    for i, t in enumerate(texts):
        w = words(t)
        gone = {p for s in range(len(w) - n + 1) if first[tuple(w[s : s + n])] < i for p in range(s, s + n)}
        out.append((len(w), len(gone), hashlib.sha256(" ".join(x for p, x in enumerate(w) if p not in gone).encode()).hexdigest()))
    return out


def test_repeats_carry_any_column_and_keep_rows_without_a_key(spark):
    passage = prose(9, 60)
    rows = [(1, passage, 7, "a"), (None, passage, 8, "b"), (2, "x " + passage, 9, "c"), (None, None, 10, "d")]
    docs = spark.createDataFrame(rows, T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("n_words", T.IntegerType(), False), T.StructField("spans", T.StringType(), False)]))
    got = sorted((r["carried"]["n_words"], r["doc_id"], r["n_words"], r["n_removed"], r["carried"]["spans"], r["text"]) for r in repeats.remove_repeats(docs, carry=("n_words", "spans")).collect())
    assert got == [(7, 1, 60, 0, "a", passage), (8, None, 60, 0, "b", passage), (9, 2, 61, 60, "c", "x "), (10, None, 0, 0, "d", None)]


@pytest.mark.parametrize("chunk_bytes", [700, 8 << 20])
def test_repeats_by_brute_force(spark, chunk_bytes):
    passage = prose(9, 70)
    texts = [None, "", prose(1, 60) + "\n" + passage + " " + prose(2, 33), passage, prose(3, 17) + " " + passage[20:] + "  tail\n", prose(4, 49), prose(4, 49), prose(5, 50), prose(5, 50), "w " * 120, "w " * 60, passage + " " + passage, prose(6, 200), edited(prose(6, 200), 2, 7)]
    got = repeats.remove_repeats(documents(spark, texts).repartition(3), carry=("lang", "Key"), chunk_bytes=chunk_bytes)
    rows = {r["doc_id"]: r for r in got.collect()}
    assert [(rows[i]["n_words"], rows[i]["n_removed"], rows[i]["kept_sha256"]) for i in range(len(texts))] == brute_repeats(texts)
    for i, r in rows.items():
        assert sum(n for _, n in r["spans"]) == r["n_removed"] and r["carried"]["Key"] == "k"
        assert r["text"] == texts[i] if not r["n_removed"] else hashlib.sha256(" ".join(words(r["text"])).encode()).hexdigest() == r["kept_sha256"]
    twice = documents(spark, texts).unionByName(documents(spark, texts))
    assert repeats.remove_repeats(twice).agg(F.sum("n_removed")).first()[0] == 2 * sum(n for _, n, _ in brute_repeats(texts))
    assert repeats.remove_repeats(documents(spark, [])).count() == 0


# 7


def labels_for(spark, marks, column):
    return spark.createDataFrame([(i, m) for i, m in marks.items()], f"doc_id long, {column} int")


def test_toxicity_folds_excuses_and_generalises(spark):
    assert toxicity.fold("1D10T,  ѕсum\n") == " idiot scum "
    assert toxicity.fold(None) == "  "
    clean = [prose(i, 80, "mnopqrstuv", 6) for i in range(400)]
    texts, marks = [], {}
    for i, t in enumerate(clean):
        w = t.split(" ")
        if i % 4 == 0:
            for k in range(0, 60, 8):
                w[k] = ("idiot", "scumbag", "zzkat")[k % 3]
        elif i % 4 == 1:
            w[10:12] = ["village", "idiot"]
        texts.append(" ".join(w))
        marks[i] = int(i % 4 == 0)
    texts += [None, "", "1d10t " * 4 + prose(1, 20, "mnopqrstuv")]
    docs = documents(spark, texts)
    lexicon = toxicity.fit_on_labels(docs, labels_for(spark, marks, "toxic"))
    assert " village idiot " in lexicon.exceptions
    rows = {r["doc_id"]: r for r in toxicity.measure(docs, lexicon, "doc_id").collect()}
    held = [i for i in marks if zlib.crc32(str(i).encode()) % 3 == 1]
    assert all((rows[i]["score"] >= 0.7) == bool(marks[i]) for i in held)
    assert rows[402]["score"] >= 0.7 and rows[400]["score"] < 0.3 and rows[401]["score"] < 0.3
    kept = toxicity.reject(docs, lexicon)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {i for i, r in rows.items() if r["score"] < 0.7}
    nothing = toxicity.fit_on_labels(docs, labels_for(spark, {0: None}, "toxic"))
    assert nothing.weights == {} and toxicity.measure(docs.limit(0), lexicon, "doc_id").count() == 0


def test_matches_by_a_naive_matcher():
    draw = random.Random(3)
    vocabulary = ["".join(draw.choice("ab") for _ in range(draw.randint(1, 6))) for _ in range(40)] + ["c" * 50]
    weights = {f" {w}{end}": round(draw.uniform(1, 4), 3) for w in vocabulary[::2] for end in ("", " ")[: draw.randint(1, 2)] if len(w) > 1}
    exceptions = {f" {draw.choice(vocabulary)} {draw.choice(vocabulary)} " for _ in range(60)}
    lexicon = toxicity.Lexicon(weights, exceptions, (0.0,) * 4)
    for k in range(200):
        text = "".join(draw.choice(vocabulary) + draw.choice([" ", ", ", "\n", " - ", "  "]) for _ in range(draw.randint(0, 60)))
        folded = toxicity.fold(text)
        own = folded.split()
        starts = [i for i, c in enumerate(folded[:-1]) if c == " " and folded[i + 1] != " "]
        excused = {i for i, (a, b) in enumerate(zip(own, own[1:], strict=False)) for i in (i, i + 1) if f" {a} {b} " in exceptions}
        expected = {}
        for i, (s, _) in enumerate(zip(starts, own, strict=True)):
            fit = [p for p in weights if folded.startswith(p, s)]
            if fit and i not in excused:
                expected[s] = weights[max(fit, key=len)]
        assert lexicon.matches(folded) == expected, k


def test_exceptions_hold_across_punctuation():
    lexicon = toxicity.Lexicon({" kill": 3.0}, {" kill time "}, (0.0,) * 4)
    assert [lexicon.measure(t)[0] for t in ("kill time", "kill, time", "KILL\n time", "kill  time", "kill times", "time kill")] == [0, 0, 0, 0, 1, 1]


def test_learning_does_not_depend_on_how_rows_are_dealt(spark, small):
    docs, marks = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    made = [toxicity.fit_on_labels(d, marks) for d in (docs.coalesce(1), docs.unionByName(docs).repartition(7, "text"))]
    assert made[0].weights == made[1].weights and made[0].exceptions == made[1].exceptions and made[0].curve == made[1].curve
    same = spark.createDataFrame([("x y z " * 30, 1), ("x y z " * 30, 1), ("x y z " * 30, 0), (None, 1), (None, 1), ("", 1), ("q", 0), ("r s", 0)], "text string, y int").withColumn("key", F.monotonically_increasing_id())
    kept = Counter(((r["text"] or "")[:5], r["y"]) for r in toxicity.one_of_each(same).collect())
    assert kept == Counter([("", 1), ("q", 0), ("r s", 0), ("x y z", 0), ("x y z", 1)])


@pytest.mark.parametrize(("name", "column", "least"), [("op7_toxicity", "toxic", 0.9), ("op9_quality", "quality", 0.93)])
def test_held_out_accuracy(spark, medium, name, column, least):
    found = queries.QUERIES[name](spark, medium).join(spark.read.parquet(f"{medium}/labels.parquet"), "doc_id").where("held_out")
    assert found.agg(F.avg((F.col("predicted") == F.col(column)).cast("double"))).first()[0] >= least
    assert found.agg(F.min("score"), F.max("score")).first() > (0.0,)


# 8


def test_candidates_of_a_word_that_leads_many_windows(monkeypatch):
    """In turns of any size the same windows are found: those that a plain search finds."""
    import pyarrow as pa

    monkeypatch.setattr(decontaminate, "_frequencies", lambda docs, vocabulary: dict.fromkeys(range(len(vocabulary)), 1))
    items = [(str(i), prose(i, 14, "abcd", 1)) for i in range(200)]
    index = decontaminate.Index(items, 3, None)
    texts = [prose(1000 + i, 200, "abcd", 1) for i in range(10)] + ["zz"]
    w = decontaminate.W.Words(pa.array(texts), decontaminate.W.ALNUM, lower=True)
    whole = sorted(zip(*index.find(w), strict=True))
    monkeypatch.setattr(decontaminate, "CANDIDATES", 50)
    assert sorted(zip(*index.find(w), strict=True)) == whole
    grams = {tuple(t.split()[s : s + 3]) for _, t in items for s in range(12)}
    assert len(whole) == sum(tuple(t.split()[s : s + 3]) in grams for t in texts for s in range(len(t.split()) - 2))


@pytest.mark.parametrize("block_bytes", [8 << 20, 150])
def test_decontamination_by_brute_force(spark, block_bytes):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")

    def alnum(t):
        return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(low))

    items = [(1, prose(1, 25)), (10, prose(2, 12)), (2, "Short item, five Words"), (3, ""), (4, None), (5, prose(1, 25)), (5, prose(3, 10))]
    texts = [None, "", items[0][1], items[0][1].upper().replace(" ", "--"), "x " + " ".join(items[0][1].split()[3:13]) + " y", prose(7, 100), "so: short item five words and short item five words", items[1][1] + " " + items[6][1], " ".join(items[0][1].split()[:9])]
    bench = spark.createDataFrame(items, "item_id long, text string").withColumn("key", F.lit("clash"))
    rows = {r["doc_id"]: r for r in decontaminate.find_items(documents(spark, texts), bench, block_bytes=block_bytes).collect()}
    for i, t in enumerate(texts):
        w, hits, ids = alnum(t), set(), set()
        for item, x in items:
            v = alnum(x)
            for g in {tuple(v[s : s + 10]) for s in range(max(1, len(v) - 9))} if v else ():
                for s in range(len(w) - len(g) + 1):
                    if tuple(w[s : s + len(g)]) == g:
                        hits.update(range(s, s + len(g)))
                        ids.add(str(item))
        assert (rows[i]["n_words"], rows[i]["hits"], rows[i]["items"]) == (len(w), sorted(hits), sorted(ids))
        assert rows[i]["text"] == t
    kept = decontaminate.drop_contaminated(documents(spark, texts), bench, block_bytes=block_bytes)
    assert {r["doc_id"] for r in kept.collect()} == {i for i in rows if not rows[i]["hits"]}
    assert decontaminate.find_items(documents(spark, texts), bench.limit(0)).where("size(hits) > 0").count() == 0
    assert decontaminate.find_items(documents(spark, []), bench).count() == 0


# 9


def test_additive_model_learns_an_interaction():
    draw = np.random.default_rng(1)
    x = draw.random((3000, 4))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    model = gam.fit(x, y)
    assert ((model.score(x) > 0.5) == y).mean() > 0.97 and (0, 1) in model.pairs
    slow = np.full(5, model.base)
    for i in range(5):
        slow[i] += sum(t[np.searchsorted(e, x[i, f], "right")] for f, (e, t) in enumerate(zip(model.edges, model.tables, strict=True)))
        slow[i] += sum(t[np.searchsorted(model.coarse[a], x[i, a], "right"), np.searchsorted(model.coarse[b], x[i, b], "right")] for (a, b), t in model.pairs.items())
    assert np.allclose(model.logit(x[:5]), slow)
    constant = gam.fit(x, np.ones(3000))
    assert constant.score(x[:2]).min() > 0.99 and gam.fit(x[:0], y[:0]).score(x[:2]).max() < 0.01


def test_features_of_odd_texts(spark):
    import pyarrow as pa

    x = gam.features(pa.array([None, "", "\n\n", "a", "A!! b|", prose(1, 2000)]))
    assert np.isfinite(x).all() and (x[:2] == 0).all()
    assert gam.features(pa.array([], pa.string())).shape == (0, len(gam.FEATURES))
    model = gam.fit(np.random.default_rng(0).random((50, len(gam.FEATURES))), np.arange(50) % 2.0)
    assert gam.score(documents(spark, [None, "x"]), model, "doc_id").count() == 2


# 10


def lm_tokens(texts):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return {i: [*words((t or "").translate(lower)), "END"] for i, t in enumerate(texts)}


def lm_counts(tokens, order):
    """Counts of the n-grams of each order, and of their contexts; a text starts with as many marks as an n-gram needs."""
    grams = [Counter() for _ in range(order + 1)]
    contexts = [Counter() for _ in range(order + 1)]
    for t in tokens:
        for k in range(1, order + 1):
            padded = ["BEGIN"] * (k - 1) + t
            for i in range(len(t)):
                grams[k][tuple(padded[i : i + k])] += 1
                contexts[k][tuple(padded[i : i + k - 1])] += 1
    return grams, contexts


def lm_mixtures(t, i, grams, contexts, weights, order):
    """The estimates of token i of a text by each order's mixture, from the lowest on; and of each order alone, with its context's count."""
    n, v = sum(grams[1].values()), len(grams[1])
    mixed = [weights[0][0] * grams[1][t[i],] / n + (1 - weights[0][0]) / (v + 1) if n else 1.0]
    own = [(grams[1][t[i],] / n if n else 0.0, n)]
    for k in range(2, order + 1):
        padded = (["BEGIN"] * (k - 1) + t)[i : i + k]
        context = contexts[k][tuple(padded[:-1])]
        own.append((grams[k][tuple(padded)] / context if context else 0.0, context))
        w = weights[k - 1][min(len(weights[k - 1]) - 1, context.bit_length())] if context and k <= len(weights) else 0.0
        mixed.append(w * own[-1][0] + (1 - w) * mixed[-1])
    return mixed, own


@pytest.mark.parametrize(("chunk_bytes", "order"), [(500, 3), (8 << 20, 3), (8 << 20, 2), (500, 1)])
def test_language_model_by_brute_force(spark, chunk_bytes, order):
    texts = [prose(i, 40, "abc", 2) for i in range(60)] + [None, "", "UNSEEN Words only", prose(3, 40, "abc", 2), prose(3, 40, "abc", 2)]
    docs = documents(spark, texts).repartition(3)
    draw = np.random.default_rng(1)
    model = language_model.Model(order)
    model.weights = given = [draw.uniform(0.1, 0.9, language_model.BUCKETS) for _ in range(order)]
    rows = {r["doc_id"]: r for r in language_model.score(docs, fold_of("doc_id", 7) != 2, order=order, chunk_bytes=chunk_bytes, model=model).collect()}
    tokens = lm_tokens(texts)
    train = [i for i in tokens if zlib.crc32(str(i).encode()) % 7 != 2]
    grams, contexts = lm_counts([tokens[i] for i in train], order)
    n, v = sum(grams[1].values()), len(grams[1])
    for i, t in tokens.items():
        assert (rows[i]["n_tokens"], rows[i]["n_known"], rows[i]["train_tokens"]) == (len(t), sum(grams[1][x,] > 0 for x in t), n)
        assert math.isclose(rows[i]["base_score"], sum(math.log10((grams[1][x,] + 1) / (n + v + 1)) for x in t), rel_tol=1e-9)
        assert math.isclose(rows[i]["score"], sum(math.log10(lm_mixtures(t, j, grams, contexts, given, order)[0][-1]) for j in range(len(t))), rel_tol=1e-9)
    assert language_model.score(documents(spark, []), F.lit(True)).count() == 0


def test_mixture_weights_by_brute_force(spark):
    """Expectation-maximisation over every held-out token, without rounded ratios, gives nearly the same weights."""
    texts = [prose(i % 50, 30, "abcd", 2) + " " + prose(100 + i, 10, "abcd", 2) for i in range(240)]
    docs = documents(spark, texts)
    model = language_model.Model(3)
    rows = language_model.score(docs, F.col("doc_id") >= 0, held_out=4, model=model).collect()
    held = {r["doc_id"] for r in docs.where(F.pmod(F.xxhash64("text"), F.lit(4)) == 0).collect()}
    assert sum(r["score"] for r in rows) > sum(r["base_score"] for r in rows) and 20 < len(held) < 120
    tokens = lm_tokens(texts)
    grams, contexts = lm_counts([t for i, t in tokens.items() if i not in held], 3)
    n, v = sum(grams[1].values()), len(grams[1])
    for k in (1, 2, 3):
        events = []
        for d in held:
            for i in range(len(tokens[d])):
                mixed, own = lm_mixtures(tokens[d], i, grams, contexts, model.weights, 3)
                events.append((own[k - 1][1].bit_length() if k > 1 else 0, own[k - 1][0], mixed[k - 2] if k > 1 else 1 / (v + 1)))
        for b in {e[0] for e in events if e[0] or k == 1}:
            at = [(x, y) for bucket, x, y in events if bucket == b]
            w = 0.5
            for _ in range(200):
                w = (sum(w * x / (w * x + (1 - w) * y) for x, y in at) + 1) / (len(at) + 2)
            made = model.weights[k - 1][b]
            likely = [sum(math.log(u * x + (1 - u) * y) for x, y in at) / len(at) for u in (w, made)]
            assert abs(w - made) < 0.05 and abs(likely[0] - likely[1]) < 2e-4, (k, b)


def test_language_model_sums_to_one(spark):
    """After each context, the estimates of all words, the end and one unseen word add up to 1."""
    texts = ["a b a b c", "b a c a", "c c b a a b"] * 12
    follow = [f"{c}{w}".strip() for c in ("", "a ", "a b ", "zz a ", "c zz ") for w in ("a", "b", "c", "yy")] + ["", "a", "a b", "zz a", "c zz"]
    docs = documents(spark, texts + follow)
    found = language_model.score(docs, F.col("doc_id") < len(texts), held_out=3, token_scores=True)
    rows = {r["doc_id"] - len(texts): r for r in found.collect()}
    for c in range(5):
        ends = [rows[4 * c + w]["token_scores"][-2] for w in range(4)] + [rows[20 + c]["token_scores"][-1]]
        assert math.isclose(sum(10**x for x in ends), 1, rel_tol=1e-9)
    assert all(math.isclose(sum(r["token_scores"]), r["score"], rel_tol=1e-9) for r in rows.values())
    wide = language_model.weights_by_bucket(np.array([3, 3]), np.array([0.0, 2.0]), np.array([9.0, 1.0]))
    assert wide[3] < 0.3 and wide[5] == 0.5


def test_pipeline_stages_take_effect(spark, small):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{small}/documents.parquet")
    ids = {r["doc_id"] for r in docs.select("doc_id").collect()}
    for name, stage in pipeline.STAGES[:-1]:
        out = stage(spark, docs, small)
        assert out.columns == docs.columns, name
        docs = spark.createDataFrame(out.collect(), docs.schema)
        left = {r["doc_id"] for r in docs.select("doc_id").collect()}
        assert left <= ids
        ids = left
    texts = dict(docs.select("doc_id", "text").collect())
    assert all(r["n_chars"] == len(r["text"]) for r in docs.collect())
    found = decontaminate.find_items(docs, spark.read.parquet(f"{small}/benchmark.parquet"))
    assert found.where("size(hits) > 0").count() == 0
    coded = {r["doc_id"]: r for r in pipeline.encode(spark, docs, small).collect()}
    assert coded.keys() == texts.keys() and all(r["round_trip"] for r in coded.values())
    assert isinstance(docs.schema, T.StructType)
