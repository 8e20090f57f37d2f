"""Families of similar documents and edges to benchmark items, against brute force."""

import itertools
import random

from copartite.plans import workloads


def prose(rng, n):
    return ["".join(rng.choices("abcdefgh", k=5)) for _ in range(n)]


def shingles(words, size=4):
    return {tuple(words[i : i + size]) for i in range(len(words) - size + 1)}


def all_pairs(texts, above=0.4):
    """The least member of each member's component over every similar pair."""
    sets = {d: shingles(t.split(" ")) for d, t in texts.items()}
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both > above * (len(sets[a]) + len(sets[b]) - both):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {(str(d), find(d)) for d in sets if find(d) != d}


def write(spark, folder, **tables):
    for name, (rows, schema) in tables.items():
        spark.createDataFrame(rows, schema).write.parquet(f"{folder}/{name}.parquet")
    return str(folder)


def test_families_are_those_of_all_pairs(spark, tmp_path):
    rng = random.Random(3)
    shared = prose(rng, 30)
    # document 1 is the least holder of what 2 and 3 share, but similar to neither
    texts = [shared + prose(rng, 200), shared + prose(rng, 10), prose(rng, 10) + shared]
    # families with passages in common whose members differ from the least one by more and more
    for _ in range(6):
        text = shared[:12] + prose(rng, 40)
        for _ in range(8):
            at = rng.randrange(len(text) - 8)
            text = text[:at] + prose(rng, 8) + text[at + 8 :]
            texts.append(text)
    texts += [texts[1], texts[9], prose(rng, 3), prose(rng, 50)]
    texts = {i + 1: " ".join(t) for i, t in enumerate(texts)}
    folder = write(spark, tmp_path, documents=([*texts.items(), (99, None)], "doc_id long, text string"))
    want = all_pairs(texts)
    assert ("3", 2) in want and not any(r == 1 for _, r in want)
    got = {(r["site"], r["reference"]) for r in workloads.copy_families(spark, folder).select("site", "reference").distinct().collect()}
    assert got == want


def test_edges_of_any_passage_of_an_item(spark, tmp_path):
    rng = random.Random(4)
    item, other, short = prose(rng, 38), prose(rng, 12), prose(rng, 3)
    docs = [
        (1, " ".join(item)),
        (2, " ".join(["x", *item[1:], "y"])),  # all windows of the item but the first
        (3, " ".join(prose(rng, 4) + item[20:30])),
        (4, " ".join(item[20:29])),
        (5, " ".join([*other[2:], *short])),
        (6, " ".join(short)),
        (7, None),
        (8, ""),
    ]
    items = [(1, " ".join(item)), (2, " ".join(other)), (3, " ".join(short)), (4, ""), (5, None)]
    folder = write(spark, tmp_path, documents=(docs, "doc_id long, text string"), benchmark=(items, "item_id long, text string"))
    got = {(r["r"], r["s"]) for r in workloads.document_item(spark, folder).collect()}
    assert got == {("1", "1"), ("2", "1"), ("3", "1"), ("5", "2"), ("5", "3"), ("6", "3")}


def test_no_items_no_edges(spark, tmp_path):
    folder = write(spark, tmp_path, documents=([(1, "a b"), (2, "")], "doc_id long, text string"), benchmark=([(1, "")], "item_id long, text string"))
    assert workloads.document_item(spark, folder).count() == 0
