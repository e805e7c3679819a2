"""Near-duplicate groups by MinHash, banding, exact confirmation and connected components.

Each document's set of five-word shingles is signed with HASHES universal hash minima; documents
that agree on all ROWS minima of one band share a bucket. Exactly equal sets are one class first,
and only the class's smallest id goes on. Buckets are worked through in rounds without ever listing
all pairs of one:

1. The buckets of the FIRST bands link their members to the smallest one (a star).
2. Over all bands, each bucket links its components, by one member each, to the first of these.
3. Buckets all of whose members are now connected are finished, however large. The members of the
   others are compared by their rarest shingles: linked sets share one of the first few when all
   sets are sorted by the same order, rare ones (by a count of hashed cells) first. Sets are keyed by
   these and by the size classes of their partners, and a pair is a candidate if the places of the
   shared shingle leave room for the threshold. So a passage that many documents share is a key only
   of sets that hold little else, and these are connected by the stars.

Candidates of steps 1 and 2 whose sizes or minima rule out the threshold are left out, the others
are confirmed on their full sets.

Components come from alternating large-star and small-star steps. A pair of similarity 0.75 shares
no band with probability 5e-6, and only one with 8e-5; confirmed links are never wrong.

Cases: null text counts as empty; empty sets link with nothing; fewer than five words are one
shingle; repeated rows get the same component; rows with a null id link with nothing, have a null
component and are kept; further columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from prefsearch.llm.common import discard, in_batches, materialize, table, worker_state

WORDS, HASHES, ROWS = 5, 128, 4
BANDS = HASHES // ROWS
#: Bands of the first round; it connects most copies, so that later rounds meet few of them.
FIRST = 4
#: A link needs 100 * intersection >= PERCENT * union.
PERCENT = 75
#: Most minima (compared by two bits each) in which linked sets differ: 24 expected, six sigma more.
DIFFER = 52
#: Growth of the size classes, and cells in which shingles of open buckets are counted.
CLASS, CELLS = 1.02, 1 << 20
CACHE_WORDS = 200_000


class Shingler:
    """Sorted distinct shingle hashes of texts."""

    def __init__(self, words: int = WORDS, seed: int = 1):
        rng = np.random.default_rng(seed)
        self.words = words
        self.place = rng.integers(1, 2**63, words, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.count = rng.integers(1, 2**63, words + 1, dtype=np.uint64)

        class Held(dict):
            def __missing__(held, word):
                out = held[word] = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
                return out

        self.held = Held()

    def sets(self, texts: list[str | None]) -> list[np.ndarray]:
        if len(self.held) > CACHE_WORDS:
            self.held.clear()
        split = [(t or "").encode().lower().split() for t in texts]
        out = []
        for w in split:
            n = len(w)
            if not n:
                out.append(np.zeros(0, np.uint64))
                continue
            h = np.fromiter(map(self.held.__getitem__, w), np.uint64, n)
            k = min(n, self.words)
            s = h[: n - k + 1] * self.place[0]
            for j in range(1, k):
                s = s + h[j : n - k + 1 + j] * self.place[j]
            s = s + self.count[k]
            s = (s ^ (s >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
            out.append(np.unique(s ^ (s >> np.uint64(29))))
        return out


class Signer:
    """Band keys and packed low bits of the minima."""

    def __init__(self, hashes: int = HASHES, rows: int = ROWS, seed: int = 2):
        rng = np.random.default_rng(seed)
        self.a = rng.integers(0, 2**63, hashes, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.b = rng.integers(0, 2**63, hashes, dtype=np.uint64)
        self.rows = rows

    def minima(self, sets: list[np.ndarray]) -> np.ndarray:
        """(sets, hashes) of non-empty sets."""
        at = np.cumsum([0] + [len(s) for s in sets[:-1]])
        x = np.concatenate(sets)
        return np.stack([np.minimum.reduceat(x * a + b, at) for a, b in zip(self.a, self.b, strict=True)], axis=1) >> np.uint64(32)

    def bands(self, minima: np.ndarray) -> np.ndarray:
        n, hashes = minima.shape
        parts = minima.reshape(n, hashes // self.rows, self.rows)
        key = np.arange(1, hashes // self.rows + 1, dtype=np.uint64)[None, :] * np.uint64(0xD6E8FEB86659FD93)
        for r in range(self.rows):
            key = (key ^ parts[:, :, r]) * np.uint64(0x9E3779B97F4A7C15)
            key = key ^ (key >> np.uint64(32))
        return key.view(np.int64)

    def bits(self, minima: np.ndarray, depth: int = 2) -> np.ndarray:
        """64-bit words: first bits of all minima, then second bits, and so on."""
        planes = [np.packbits(((minima >> np.uint64(k)) & np.uint64(1)).astype(np.uint8), axis=1) for k in range(depth)]
        return np.ascontiguousarray(np.concatenate(planes, axis=1)).view(np.int64)


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, set_a, set_b (128-bit digest of the set), bands, bits."""

    def work(batches):
        shingler, signer = worker_state("shingler", Shingler), Signer()
        for batch in batches:
            for a in range(0, batch.num_rows, 128):
                ids, texts = batch.column(0).slice(a, 128), batch.column(1).slice(a, 128).to_pylist()
                sets = shingler.sets(texts)
                digests = np.frombuffer(b"".join(hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets), np.int64).reshape(-1, 2)
                full = [k for k, s in enumerate(sets) if len(s)]
                bands: list = [[]] * len(sets)
                bits: list = [[]] * len(sets)
                if full:
                    minima = signer.minima([sets[k] for k in full])
                    for k, x, y in zip(full, signer.bands(minima).tolist(), signer.bits(minima).tolist(), strict=True):
                        bands[k], bits[k] = x, y
                yield pa.RecordBatch.from_arrays(
                    [ids, pa.array([len(s) for s in sets], pa.int64()), pa.array(digests[:, 0]), pa.array(digests[:, 1]), pa.array(bands, pa.list_(pa.int64())), pa.array(bits, pa.list_(pa.int64()))],
                    names=["doc_id", "n_shingles", "set_a", "set_b", "bands", "bits"],
                )

    schema = "doc_id long, n_shingles long, set_a long, set_b long, bands array<long>, bits array<long>"
    return in_batches(docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text"), work, schema)


def cell_counts(texts: DataFrame) -> np.ndarray:
    """How many shingles of the texts (doc_id, text) fall into each of CELLS cells, as eighths of
    powers of two (a byte each): a bounded table that orders shingles, rare ones first. Any table
    gives the same links."""

    def work(batches):
        shingler, total = worker_state("shingler", Shingler), np.zeros(CELLS, np.int64)
        for batch in batches:
            for a in range(0, batch.num_rows, 512):
                sets = shingler.sets(batch.column(0).slice(a, 512).to_pylist())
                total += np.bincount((np.concatenate(sets) & np.uint64(CELLS - 1)).astype(np.int64), minlength=CELLS)
        cells = np.flatnonzero(total)
        for a in range(0, len(cells), 1 << 16):
            some = cells[a : a + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], names=["cell", "n"])

    counted = in_batches(texts.select("text"), work, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n"))
    held = counted.select("cell", F.least(F.floor(8 * F.log2("n")), F.lit(255)).cast("short").alias("n")).toArrow()
    out = np.zeros(CELLS, np.uint8)
    out[held.column("cell").to_numpy()] = held.column("n").to_numpy()
    return out


def size_class(n: str) -> str:
    return f"cast(floor(ln({n}) / ln({CLASS})) as int)"


def needed(n, m):
    """Least intersection of linked sets of n and m shingles."""
    return -(-PERCENT * (n + m) // (100 + PERCENT))


def rare_keys(members: DataFrame, counts: np.ndarray) -> DataFrame:
    """key, id, n, at, root, minor, bits: for each class of partners of members (doc_id, text, root,
    minor, own class, classes, bits), the rare shingles of which a linked partner of that class must
    share one, and their places in the common order."""

    def work(batches):
        shingler = worker_state("shingler", Shingler)
        for batch in batches:
            for a in range(0, batch.num_rows, 64):
                some = batch.slice(a, 64)
                keys, places, sizes, rows = [], [], [], []
                for k, (s, own, classes) in enumerate(zip(shingler.sets(some.column(1).to_pylist()), some.column(4).to_pylist(), some.column(5).to_pylist(), strict=True)):
                    n = len(s)
                    s = s[np.lexsort((s, counts[(s & np.uint64(CELLS - 1)).astype(np.int64)]))]
                    for c in classes:
                        least = max(int(CLASS**c) - 1, -(-PERCENT * n // 100))  # under the class's bound by one, for rounding
                        first = s[: max(n - needed(n, least) + 1, 0)]
                        pair = ((min(own, c) << 20) + max(own, c)) * 0xD6E8FEB86659FD93 % 2**64
                        key = (first ^ np.uint64(pair)) * np.uint64(0x9E3779B97F4A7C15)
                        keys.append(key ^ (key >> np.uint64(32)))
                        places.append(np.arange(len(first), dtype=np.int32))
                        sizes.append(np.full(len(first), n, np.int32))
                        rows.append(np.full(len(first), k, np.int64))
                if keys:
                    at = pa.array(np.concatenate(rows))
                    columns = [np.concatenate(keys).view(np.int64), np.concatenate(sizes), np.concatenate(places)]
                    yield pa.RecordBatch.from_arrays([pa.array(columns[0]), some.column(0).take(at), *map(pa.array, columns[1:]), *(some.column(k).take(at) for k in (2, 3, 6))], names=["key", "id", "n", "at", "root", "minor", "bits"])

    return in_batches(members.select("doc_id", "text", "root", "minor", "own", "classes", "bits"), work, "key long, id long, n int, at int, root long, minor boolean, bits array<long>")


def possible(n: str, m: str, p: str, q: str) -> F.Column:
    """Whether sets of n and m shingles with packed bits p and q may reach the threshold."""
    words = HASHES // 64
    differ = " + ".join(f"bit_count(({p}[{k}] ^ {q}[{k}]) | ({p}[{k + words}] ^ {q}[{k + words}]))" for k in range(words))
    return F.expr(f"100 * least({n}, {m}) >= {PERCENT} * greatest({n}, {m}) AND {differ} <= {DIFFER}")


def confirm(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Those of the pairs (a, b) whose full sets reach the threshold."""
    left, right = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("x")), texts.select(F.col("doc_id").alias("b"), F.col("text").alias("y"))
    rows = pairs.join(right, "b").join(left, "a").sortWithinPartitions("a")

    def work(batches):
        shingler = worker_state("shingler", Shingler)
        last, known = None, None
        for batch in batches:
            good = []
            a = batch.column(0).to_pylist()
            for k, i in enumerate(a):
                if last != i or known is None:
                    last, known = i, shingler.sets([batch.column(2)[k].as_py()])[0]
                other = shingler.sets([batch.column(3)[k].as_py()])[0]
                both = len(np.intersect1d(known, other, assume_unique=True))
                good.append(100 * both >= PERCENT * (len(known) + len(other) - both))
            mask = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], names=["a", "b"])

    return in_batches(rows.select("a", "b", "x", "y"), work, "a long, b long")


def components(edges: DataFrame, label: str = "components") -> DataFrame:
    """node, root (the smallest node reachable) of all nodes of edges (a, b), by alternating
    large-star and small-star steps until nothing changes. Each step is written to shared storage;
    whether it changed anything is observed as it is written."""

    def step(df):
        """df (u, v; u > v), written, and a digest of its rows."""
        seen = Observation()
        digest = F.count(F.lit(1)), F.coalesce(F.bit_xor(F.xxhash64("u", "v")), F.lit(0)), F.coalesce(F.sum(F.hash("v", "u").cast("long")), F.lit(0))
        held = materialize(df.observe(seen, *(x.alias(f"d{k}") for k, x in enumerate(digest))), label)
        return held, seen.get

    now, n = step(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    was = None
    while was != n:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy(F.col("u").alias("at")).agg(F.least(F.min("v"), F.col("at")).alias("m"))
        large = now.withColumnRenamed("v", "at").join(least, "at").select("u", F.col("m").alias("v"))
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        star = small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))).distinct()
        was = n
        after, n = step(star)
        discard(now)
        now = after
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept; one row per row of docs (doc_id, text)."""
    held = materialize(sketches(docs), "sketches")
    linkable = held.where("n_shingles > 0 AND doc_id IS NOT NULL")
    classes = materialize(linkable.groupBy("set_a", "set_b").agg(F.min(F.struct("doc_id", "n_shingles", "bands", "bits")).alias("s")).select("set_a", "set_b", F.col("s.doc_id").alias("id"), F.col("s.n_shingles").alias("n"), F.col("s.bands").alias("bands"), F.col("s.bits").alias("bits")), "classes")
    nodes = classes.select("id", "n", "bits")

    def sized(pairs: DataFrame) -> DataFrame:
        x, y = nodes.toDF("a", "n", "p"), nodes.toDF("b", "m", "q")
        return pairs.join(x, "a").join(y, "b").where(possible("n", "m", "p", "q")).select("a", "b")

    def stars(rows: DataFrame) -> DataFrame:
        """Candidates between each key's members (key, id) and the smallest one."""
        first = rows.groupBy("key").agg(F.min("id").alias("pivot"), F.count(F.lit(1)).alias("c")).where("c > 1").select("key", "pivot")
        return sized(rows.join(first, "key").where("id <> pivot").select(F.col("pivot").alias("a"), F.col("id").alias("b")).distinct())

    def in_buckets(roots: DataFrame) -> DataFrame:
        """key, id, n, root over all bands."""
        known = classes.select("id", "n", "bands").join(roots.select(F.col("node").alias("id"), "root"), "id", "left")
        return known.select(F.explode("bands").alias("key"), "id", "n", F.coalesce("root", "id").alias("root"))

    whole = docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text")
    texts: DataFrame | None = None

    def fetch(ids: DataFrame) -> None:
        """Texts of the ids (doc_id) that earlier rounds have not fetched."""
        nonlocal texts
        wanted = materialize(ids if texts is None else ids.join(texts.select("doc_id"), "doc_id", "left_anti"), "wanted")
        if texts is None or wanted.limit(1).count():
            new = materialize(whole.join(wanted, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text")), "texts")
            texts = new if texts is None else texts.unionByName(new)

    def confirmed(pairs: DataFrame) -> DataFrame:
        fetch(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct())
        return materialize(confirm(pairs, texts), "links")

    def across(rows: DataFrame) -> DataFrame:
        """Candidates between components of open buckets (key, id, n, root, minor), one of each pair
        not in the main component of a bucket."""
        rows = rows.withColumn("own", F.expr(size_class("n")))
        held = rows.groupBy("key").agg(F.collect_set("own").alias("all"), F.collect_set(F.when(F.col("minor"), F.col("own"))).alias("few"))
        near = F.expr(f"filter(if(minor, all, few), c -> c between {size_class(f'n * {PERCENT / 100}')} - 1 and {size_class(f'n * {100 / PERCENT}')} + 1)")
        members = rows.join(held, "key").select("id", "root", "own", "minor", near.alias("classes"))
        members = members.groupBy("id").agg(F.first("root").alias("root"), F.first("own").alias("own"), F.max("minor").alias("minor"), F.array_distinct(F.flatten(F.collect_set("classes"))).alias("classes"))
        members = members.join(nodes.select("id", "bits"), "id").withColumnRenamed("id", "doc_id")
        open_texts = materialize(texts.join(members, "doc_id"), "open_texts")
        keyed = rare_keys(open_texts, cell_counts(open_texts))
        x, y = keyed.where("minor").toDF("key", "a", "n", "p", "r", "d", "t"), keyed.toDF("key", "b", "m", "q", "s", "e", "u")
        fits = f"{100 + PERCENT} * (1 + least(n - 1 - p, m - 1 - q)) >= {PERCENT} * (n + m)"
        found = x.join(y, (x.key == y.key) & F.expr(f"r <> s AND (NOT e OR a < b) AND {fits}") & possible("n", "m", "t", "u"))
        return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()

    def joined(roots: DataFrame, links: DataFrame) -> DataFrame:
        """Components of earlier ones (node, root) and further links (a, b)."""
        return components(roots.toDF("a", "b").unionByName(links))

    tested = materialize(stars(classes.select(F.explode(F.slice("bands", 1, FIRST)).alias("key"), "id")), "stars")
    roots = components(confirmed(tested))

    one_each = in_buckets(roots).groupBy("key", "root").agg(F.min("id").alias("id")).select("key", "id")
    more = materialize(stars(one_each).join(tested, ["a", "b"], "left_anti"), "stars")
    tested = tested.unionByName(more)
    roots = joined(roots, confirmed(more))

    rows = in_buckets(roots)
    parts = rows.groupBy("key", "root").agg(F.count(F.lit(1)).alias("c"))
    open_keys = parts.groupBy("key").agg(F.max(F.struct("c", "root")).alias("main"), F.count(F.lit(1)).alias("k")).where("k > 1").select("key", F.col("main.root").alias("main"))
    rest = materialize(rows.join(open_keys, "key").select("key", "id", "n", "root", (F.col("root") != F.col("main")).alias("minor")), "open")
    fetch(rest.select(F.col("id").alias("doc_id")).distinct())
    pairs = materialize(across(rest).join(tested, ["a", "b"], "left_anti"), "across")
    roots = joined(roots, materialize(confirm(pairs, texts), "links"))  # texts of open buckets are there
    by_set = classes.select("set_a", "set_b", "id").join(roots.select(F.col("node").alias("id"), "root"), "id", "left").select("set_a", "set_b", F.coalesce("root", "id").alias("component_id"))
    grouped = linkable.select("doc_id", "n_shingles", "set_a", "set_b").join(by_set, ["set_a", "set_b"]).select("doc_id", "n_shingles", "component_id")
    alone = held.where("n_shingles = 0 OR doc_id IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return grouped.unionByName(alone).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def op3_minhash_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
