import math
import random
import re

import numpy as np

from prefsearch.llm import neardup
from prefsearch.llm.neardup import Shingler, Signer, cell_counts, components, near_duplicates, needed, op3_minhash_neardup, rare_keys


def shingles(text):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", low)
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def brute(rows):
    """component by id, from all pairs that share a shingle."""
    sets = {i: shingles(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    by = {}
    for i, s in sets.items():
        for x in s:
            by.setdefault(x, []).append(i)
    seen = set()
    for ids in by.values():
        for k, a in enumerate(ids):
            for b in ids[k + 1 :]:
                if (a, b) not in seen:
                    seen.add((a, b))
                    if 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                        x, y = sorted((find(a), find(b)))
                        root[y] = x
    return {i: (len(sets[i]), find(i)) for i in sets}


def result(df):
    return {r.doc_id: (r.n_shingles, r.component_id) for r in df.collect()}


def test_shingle_sets():
    for t in [None, "", " \t", "A b", "a B c d e", "a b c d e f a b c d e", "É é x y z w", "a\x0bb\x1cc d"] + ["x y " * 50]:
        assert len(Shingler().sets([t])[0]) == len(shingles(t))
    one, two = Shingler().sets(["Foo BAR baz", "foo bar  baz\n"])
    assert np.array_equal(one, two)


def test_minima_estimate_similarity():
    x = np.random.default_rng(0).integers(0, 2**63, 4000, dtype=np.uint64)
    s = Signer(hashes=1024)
    m = s.minima([x[:3000], x[1000:]])
    assert abs((m[0] == m[1]).mean() - 0.5) < 0.06


def test_whole_table(spark):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()]
    got = op3_minhash_neardup(spark, "/root/testdata/sf0.01")
    assert result(got) == brute(rows)


def hot_rows():
    rnd = random.Random(1)
    word = lambda: "".join(rnd.choices("abcdef", k=6))
    base = [word() for _ in range(120)]
    passage = [word() for _ in range(40)]
    rows = []
    for _ in range(150):  # near copies
        w = list(base)
        for _ in range(rnd.randrange(6)):
            w[rnd.randrange(len(w))] = word()
        rows.append(" ".join(w))
    chain = list(base)
    for _ in range(30):  # each near its neighbour only
        chain = [word(), *chain[:-1]]
        rows.append(" ".join(chain))
    for _ in range(120):  # a common passage, different documents
        rows.append(" ".join(passage + [word() for _ in range(rnd.randrange(4, 14))]))
    rows += ["same text here"] * 60 + ["", None, "one"]
    rnd.shuffle(rows)
    return [(k, t) for k, t in enumerate(rows)]


def test_hot_groups(spark):
    rows = hot_rows()
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, component_id int").repartition(3)
    assert result(near_duplicates(docs)) == brute(rows)


def copies(n, edits, words=150):
    """Near copies of one text, many of them too far from it to be linked with it."""
    rnd = random.Random(5)
    word = lambda: "".join(rnd.choices("abcdefgh", k=7))
    base, swaps = [word() for _ in range(words)], [(rnd.randrange(words), word()) for _ in range(60)]
    rows = []
    for k in range(n):
        w = list(base)
        for at, to in rnd.sample(swaps, rnd.randrange(edits)):
            w[at] = to
        rows.append((k, " ".join(w)))
    return rows


def test_large_group_of_near_copies(spark):
    rows = copies(1200, 11)
    assert result(near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"))) == brute(rows)


def test_rare_keys_find_all_links(spark):
    rows = [(i, t) for i, t in hot_rows() + [(1000 + i, t) for i, t in copies(80, 11, 60)] if shingles(t)]
    sets = {i: shingles(t) for i, t in rows}
    classes = {i: int(math.log(len(s)) / math.log(neardup.CLASS)) for i, s in sets.items()}
    every = sorted(set(classes.values()))
    members = spark.createDataFrame([(i, t, i, True, classes[i], every, [i]) for i, t in rows], "doc_id long, text string, root long, minor boolean, own int, classes array<int>, bits array<long>")
    by = {}
    for r in rare_keys(members, cell_counts(members)).collect():
        by.setdefault(r.key, []).append((r.id, r.n, r["at"]))
    found = {(a, b) for held in by.values() for a, n, p in held for b, m, q in held if a < b and 1 + min(n - 1 - p, m - 1 - q) >= needed(n, m)}
    linked = {(a, b) for a, x in sets.items() for b, y in sets.items() if a < b and 100 * len(x & y) >= 75 * len(x | y)}
    assert linked <= found
    assert len(found) < len(sets) * (len(sets) - 1) / 4


def test_components_of_chains(spark):
    rnd = random.Random(2)
    edges = [(k, k + 1) for k in range(100, 160)] + [(7, 900), (900, 5), (3, 3), (5, 7)]
    rnd.shuffle(edges)
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{k: 100 for k in range(100, 161)}, 7: 5, 900: 5, 5: 5}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_nulls_repeats_and_empty(spark):
    rows = [(4, "a b c d e f g"), (4, "a b c d e f g"), (9, "A b c d e f g"), (1, None), (2, ""), (None, "a b c d e f g")]
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id or -1, r.component_id or -1, r.kept) for r in got) == [(-1, -1, True), (1, 1, True), (2, 2, True), (4, 4, True), (4, 4, True), (9, 4, False)]
    assert near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0
