"""Quality by hierarchical empirical Bayes.

A logistic model reads a document's form (shares of capitals, signs and repeats), a naive Bayes
lexicon of letter groups reads it for toxicity. A document's site adds evidence to both: labelled
outcomes (good, toxic) are counted by path and by host, host rates are shrunk toward the global rate
and path rates toward their host's, each with a Beta prior whose strength comes from the moments of
all sites at that level. The site's log odds beyond the global ones are added to the document's.

The document models are fitted on a bounded sample, the TRAIN_LABELLED labelled ids of smallest hash
(letter groups are proposed by about TRAIN_TOXIC toxic ones of them); site counts cover all labelled
rows. The documents of the given tables have no URL: there the host is `source` and the path below
it `lang`. with_site() takes host and path from the URLs of tables that have them.

Cases: null text counts as empty; null host or language is an empty name; sites without labels have
the rate above them; labels that are null, or of ids that no document has, are not used; of several
labels of one id the worst counts; without any labels nothing is rejected; repeated rows are scored
alike; further columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.llm.common import in_batches, materialize, release, schema_with, table
from prefsearch.llm.warc import canonical_url

TRAIN_LABELLED = 20000
TRAIN_TOXIC = 1500
#: A document is marked by a letter group that makes up RATE of its words. A group may enter the
#: lexicon if it marks so large a share of toxic documents, and ODDS times the share of others; so
#: many proposals at most; each toxic document is to be marked COVER times.
RATE, SHARE, ODDS, PROPOSALS, COVER = 0.004, 0.03, 10.0, 20_000, 3
GROUP_LENGTHS = (4, 5, 6, 7)
#: Most sites whose rates are sent to all executors; beyond it they are joined by shuffling.
BROADCAST_SITES = 100_000
SIGNS = {"upper": bytes(range(65, 91)), "digit": bytes(range(48, 58)), "bar": b"|", "call": b"!", "sign": b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~", "rare": b"#$%&*<>@[\\]^_`{|}~", "space": b" \t\n\r"}
FORM = (*SIGNS, "same_lines", "same_words", "word_length", "words")
LETTERS = re.compile(r"[^\W\d_]+")


def form(text: str | None) -> list[float]:
    """Features of FORM: shares of bytes, shares of repeated lines and words, sizes."""
    raw = (text or "").encode()
    n, lines, words = max(1, len(raw)), (text or "").split("\n"), (text or "").split()
    out = [(len(raw) - len(raw.translate(None, delete=chars))) / n for chars in SIGNS.values()]
    many = max(1, len(words))
    return [*out, 1 - len(set(lines)) / len(lines), 1 - len(set(words)) / many, len(raw) / many, math.log1p(len(words))]


def _expand(x: np.ndarray) -> np.ndarray:
    """Roots of shares, squares, and repeats by size, to bend the borders of a linear model."""
    root = np.sqrt(np.abs(x[:, : len(SIGNS)]))
    return np.column_stack([x, root, x * x, x[:, -3] * x[:, -1], x[:, -4] * x[:, -1]])


@dataclass
class Logistic:
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray

    def __call__(self, x: np.ndarray) -> np.ndarray:
        """Log odds."""
        z = np.clip((_expand(x) - self.mean) / self.scale, -8, 8)
        return np.clip(z @ self.weights[1:] + self.weights[0], -30, 30)


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.1, rounds: int = 30) -> Logistic:
    wide = _expand(x)
    mean, scale = wide.mean(axis=0), wide.std(axis=0) + 1e-9
    z = np.column_stack([np.ones(len(x)), np.clip((wide - mean) / scale, -8, 8)])
    w = np.zeros(z.shape[1])
    keep = np.full(z.shape[1], ridge)
    keep[0] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p) + 1e-6)[:, None]).T @ z + np.diag(keep), z.T @ (y - p) - keep * w)
        w += step / max(1.0, np.abs(step).max())
        if np.abs(step).max() < 1e-6:
            break
    return Logistic(mean, scale, w)


def plain(text: str | None) -> str:
    """Lower-case words of letters with one space around each."""
    return f" {' '.join(LETTERS.findall((text or '').lower()))} "


def letter_groups(text: str | None) -> set[str]:
    out: set[str] = set()
    for w in set(plain(text).split()):
        w = f" {w} "
        for k in GROUP_LENGTHS:
            out.update(w[i : i + k] for i in range(len(w) - k + 1))
    return out


class Lexicon:
    """Finds which of some letter groups a text has, in one pass."""

    def __init__(self, groups: list[str]):
        self.automaton = ahocorasick.Automaton()
        for k, g in enumerate(groups):
            self.automaton.add_word(g, k)
        if groups:
            self.automaton.make_automaton()

    def __call__(self, text: str | None) -> tuple[int, dict[int, int]]:
        """Number of words, and occurrences by group."""
        low = plain(text)
        return low.count(" ") - 1, Counter(k for _, k in self.automaton.iter(low)) if len(self.automaton) and text else {}

    def marks(self, text: str | None) -> list[int]:
        words, found = self(text)
        return [k for k, n in found.items() if n >= RATE * words]


@dataclass
class Model:
    """good: log odds of quality by form, or None. groups: what an occurrence of a letter group adds
    to the log odds of toxicity; per_word: what each word takes away (Poisson rates by class)."""

    good: Logistic | None = None
    groups: dict[str, float] = field(default_factory=dict)
    per_word: float = 0.0
    toxic_prior: float = -30.0

    def evidence(self, words: int, found: dict[int, int], weights: list[float]) -> float:
        return sum(weights[k] * n for k, n in found.items()) - self.per_word * words

    def scorer(self):
        lexicon, weights = Lexicon(list(self.groups)), list(self.groups.values())

        def score(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
            good = self.good(np.array([form(t) for t in texts]).reshape(len(texts), len(FORM))) if self.good and texts else np.full(len(texts), 30.0)
            bad = [self.toxic_prior + self.evidence(*lexicon(t), weights) if weights else -30.0 for t in texts]
            return good, np.clip(np.array(bad, float), -30, 30)

        return score


def usable_labels(labels: DataFrame) -> DataFrame:
    """One row per id: doc_id, quality, toxic (0 or 1, or null)."""
    rows = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality"), F.col("toxic").cast("int").alias("toxic"))
    return rows.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("toxic").alias("toxic"))


def train(docs: DataFrame, labels: DataFrame, most: int = TRAIN_LABELLED) -> Model:
    sample = usable_labels(labels).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    chosen = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(sample), "doc_id")  # TRAIN_LABELLED rows at most
    chosen = materialize(chosen, "labelled")

    def features(batches):
        for batch in batches:
            rows = [form(t.as_py()) for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.list_(pa.float64())), batch.column(1)], names=["x", "y"])

    rows = in_batches(chosen.where("quality IS NOT NULL").select("text", "quality"), features, "x array<double>, y int").limit(2 * most).collect()
    model = Model()
    if rows and 0 < sum(r.y for r in rows) < len(rows):
        x, y = np.array([r.x for r in rows]), np.array([r.y for r in rows], float)
        order = np.lexsort((*x.T, y))
        model.good = fit_logistic(x[order], y[order])
    judged = chosen.where("toxic IS NOT NULL")
    n = judged.agg(F.count_if(F.col("toxic") > 0).alias("bad"), F.count_if(F.col("toxic") == 0).alias("fine")).first()
    if n.bad and n.fine:
        learn_toxic(model, judged, n.bad, n.fine)
    release()
    return model


def learn_toxic(model: Model, judged: DataFrame, bad: int, fine: int) -> None:
    """Letter groups that toxic documents share and others lack. Of those, few are taken: in turn
    the one that most toxic documents have which fewer than COVER of the taken ones mark."""
    some = judged.where((F.col("toxic") > 0) & (F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < 1_000_000 * min(1.0, TRAIN_TOXIC / bad))).select("text")

    def proposed(batches):
        seen: Counter = Counter()
        flush = lambda: pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], names=["g", "n"])
        for batch in batches:
            for t in batch.column(0):
                seen.update(letter_groups(t.as_py()))
                if len(seen) > 200_000:
                    yield flush()
                    seen.clear()
        yield flush()

    shared = in_batches(some, proposed, "g string, n long").groupBy("g").agg(F.sum("n").alias("n")).where(F.col("n") >= max(2, SHARE * min(bad, TRAIN_TOXIC)))
    groups = [r.g for r in shared.orderBy(F.desc("n"), "g").limit(PROPOSALS).collect()]

    def counted(batches):
        lexicon = Lexicon(groups)
        seen = np.zeros((2, len(groups)), np.int64)
        for batch in batches:
            for t, y in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
                seen[int(y > 0), lexicon.marks(t.as_py())] += 1
        at = np.flatnonzero(seen.sum(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(seen[0, at]), pa.array(seen[1, at])], names=["k", "fine", "bad"])

    totals = in_batches(judged.select("text", "toxic"), counted, "k long, fine long, bad long").groupBy("k").agg(F.sum("fine").alias("fine"), F.sum("bad").alias("bad")).collect()  # PROPOSALS rows at most
    odds = {groups[r.k]: ((r.bad + 0.5) / (bad + 1)) / ((r.fine + 0.5) / (fine + 1)) for r in totals if r.bad >= SHARE * bad}
    rare = sorted(g for g, x in odds.items() if x >= ODDS)
    wrong = {groups[r.k]: r.fine / fine for r in totals}

    def found(batches):
        lexicon = Lexicon(rare)
        for batch in batches:
            words, ids, times = [], [], []
            for t in batch.column(0):
                n, hits = lexicon(t.as_py())
                words.append(n)
                ids.append(list(hits))
                times.append(list(hits.values()))
            yield pa.RecordBatch.from_arrays([pa.array(words, pa.int64()), pa.array(ids, pa.list_(pa.int32())), pa.array(times, pa.list_(pa.int32())), batch.column(1)], names=["words", "ids", "times", "toxic"])

    rows = in_batches(judged.select("text", "toxic"), found, "words long, ids array<int>, times array<int>, toxic int").collect()  # TRAIN_LABELLED rows at most
    marks = [{k for k, n in zip(r.ids, r.times, strict=True) if n >= RATE * r.words} for r in rows if r.toxic > 0]
    marked_by: dict[int, set[int]] = {}
    for d, ks in enumerate(marks):
        for k in ks:
            marked_by.setdefault(k, set()).add(d)
    times = [0] * len(marks)
    taken: list[int] = []
    left = dict(marked_by)
    while left:
        # groups of the same stem mark the same documents: one of them is enough
        left = {k: ds for k, ds in left.items() if not taken or len(ds & marked_by[taken[-1]]) < 0.8 * len(ds | marked_by[taken[-1]])}
        worth = {k: sum(times[d] < COVER for d in ds) / bad - 3 * wrong[rare[k]] for k, ds in left.items()}
        best = max(worth, key=lambda k: (worth[k], odds[rare[k]], -k), default=None)
        if best is None or worth[best] < 0.005:
            break
        taken.append(best)
        for d in left.pop(best):
            times[d] += 1
    chosen = {k: n for n, k in enumerate(taken)}
    counts, words = np.zeros((2, len(taken))), np.zeros(2)
    held = []
    for r in rows:
        hits = {chosen[k]: n for k, n in zip(r.ids, r.times, strict=True) if k in chosen}
        held.append((r.words, hits))
        words[int(r.toxic > 0)] += r.words
        for k, n in hits.items():
            counts[int(r.toxic > 0), k] += n
    rates = (counts + 0.5) / (words[:, None] + 1)
    weights = np.log(rates[1] / rates[0]).tolist()
    model.groups = dict(zip((rare[k] for k in taken), weights, strict=True))
    model.per_word = float((rates[1] - rates[0]).sum())
    sums = [model.evidence(n, hits, weights) for n, hits in held]
    clean, toxic = (np.array([x for x, r in zip(sums, rows, strict=True) if (r.toxic > 0) == y]) for y in (False, True))
    # the border with the least errors, those among clean documents counting tenfold
    steps = np.quantile(np.concatenate([clean, toxic]), np.linspace(0, 1, 2001))
    costs = 10 * (clean[None, :] >= steps[:, None]).mean(axis=1) + (toxic[None, :] < steps[:, None]).mean(axis=1)
    at = int(np.argmin(costs))
    below = steps[steps < steps[at]]
    model.toxic_prior = -float((steps[at] + below[-1]) / 2 if len(below) else steps[at])


def document_evidence(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """docs with _good and _bad: the document's log odds. A narrow pass."""
    schema = schema_with(docs, _good="double", _bad="double")
    at = docs.columns.index(text)

    def work(batches):
        score = model.scorer()
        for batch in batches:
            good, bad = score(batch.column(at).to_pylist())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(good, pa.float64()), pa.array(bad, pa.float64())], names=[*batch.schema.names, "_good", "_bad"])

    return in_batches(docs, work, schema)


def _strength(rates: DataFrame, n: str, k: str, above: str) -> float:
    """Pseudo-counts of the Beta prior by moments: the spread of rates around those above them
    beyond what sampling alone would give."""
    r = F.col(k) / F.col(n) - F.col(above)
    row = rates.where(F.col(n) >= 2).agg(F.sum(F.col(n) * r * r).alias("spread"), F.sum(F.col(above) * (1 - F.col(above))).alias("noise"), F.sum(n).alias("n"), F.sum(F.col(n) * F.col(above) * (1 - F.col(above))).alias("v")).first()
    if not row.n or not row.v:
        return 100.0
    extra = (row.spread - row.noise) / row.n  # variance between sites
    return float(min(1e6, max(1.0, row.v / row.n / extra - 1))) if extra > 0 else 1e6


def _posteriors(paths: DataFrame, n: str, k: str, rate: str) -> tuple[DataFrame, float]:
    """_host, _path and the shrunk rate of sites with k of n outcomes, and the global rate."""
    hosts = paths.where(F.col(n) > 0).groupBy("_host").agg(F.sum(n).alias("hn"), F.sum(k).alias("hk"))
    total = hosts.agg(F.sum("hn").alias("n"), F.sum("hk").alias("k")).first()
    overall = (total.k + 0.5) / (total.n + 1) if total.n else 0.5
    hosts = hosts.withColumn("above", F.lit(overall))
    s = _strength(hosts, "hn", "hk", "above")
    hosts = hosts.withColumn("host_rate", (F.col("hk") + s * F.col("above")) / (F.col("hn") + s)).select("_host", "host_rate")
    both = paths.where(F.col(n) > 0).join(hosts, "_host")
    t = _strength(both, n, k, "host_rate")
    rates = both.select("_host", "_path", ((F.col(k) + t * F.col("host_rate")) / (F.col(n) + t)).alias(rate))
    return rates.unionByName(hosts.select("_host", F.lit(None).cast("string").alias("_path"), F.col("host_rate").alias(rate))), overall


def with_site(rows: DataFrame, url: str = "url") -> DataFrame:
    """rows with host and path (the first part of the path) of a canonical URL; empty if null."""
    key = F.coalesce(canonical_url(F.col(url)), F.lit(""))
    return rows.withColumn("host", F.regexp_extract(key, "^([^/?]*)", 1)).withColumn("path", F.regexp_extract(key, "^[^/?]*/([^/?]*)", 1))


def site_rates(docs: DataFrame, labels: DataFrame, host: str = "source", path: str = "lang") -> tuple[DataFrame, float, float]:
    """_host, _path, rate (good documents), toxic_rate of all labelled sites (those of path null: the
    host's own), and both global rates."""
    name = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    sites = docs.select(F.col("doc_id").cast("long").alias("doc_id"), name(host).alias("_host"), name(path).alias("_path"))
    paths = sites.join(usable_labels(labels), "doc_id").groupBy("_host", "_path")
    paths = materialize(paths.agg(F.count("quality").alias("n"), F.count_if(F.col("quality") > 0).alias("k"), F.count("toxic").alias("tn"), F.count_if(F.col("toxic") > 0).alias("tk")), "paths")
    good, overall = _posteriors(paths, "n", "k", "rate")
    bad, overall_bad = _posteriors(paths, "tn", "tk", "toxic_rate")
    same = (F.col("g._host") == F.col("b._host")) & F.col("g._path").eqNullSafe(F.col("b._path"))
    both = good.alias("g").join(bad.alias("b"), same, "full").select(F.coalesce("g._host", "b._host").alias("_host"), F.coalesce("g._path", "b._path").alias("_path"), "rate", "toxic_rate")
    return both, overall, overall_bad


def judge(docs: DataFrame, labels: DataFrame, model: Model, known: tuple[DataFrame, float, float], host: str = "source", path: str = "lang") -> DataFrame:
    """docs with quality_score, toxic_score (0 to 1) and keep."""
    rates, overall, overall_bad = known
    rates = materialize(rates, "rates")
    few = rates.limit(BROADCAST_SITES + 1).count() <= BROADCAST_SITES
    side = F.broadcast if few else (lambda df: df)
    name = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    scored = document_evidence(docs, model).withColumn("_host", name(host)).withColumn("_path", name(path))
    paths = rates.where("_path IS NOT NULL").select("_host", "_path", F.col("rate").alias("_path_rate"), F.col("toxic_rate").alias("_path_bad"))
    hosts = rates.where("_path IS NULL").select("_host", F.col("rate").alias("_host_rate"), F.col("toxic_rate").alias("_host_bad"))
    joined = scored.join(side(paths), ["_host", "_path"], "left").join(side(hosts), "_host", "left")
    logit = lambda c: F.log(c / (1 - c))

    def beyond(level: str, among_all: float):
        rate = F.coalesce(f"_path_{level}", f"_host_{level}", F.lit(among_all))
        return logit(F.greatest(F.least(rate, F.lit(1 - 1e-6)), F.lit(1e-6))) - math.log(among_all / (1 - among_all))

    good, bad = F.col("_good") + beyond("rate", overall), F.col("_bad") + beyond("bad", overall_bad)
    p = lambda z: 1 / (1 + F.exp(-z))
    return joined.select(*docs.columns, F.round(p(good), 9).alias("quality_score"), F.round(p(bad), 9).alias("toxic_score"), ((good >= 0) & (bad < 0)).alias("keep"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    rows = docs.select("doc_id", "text", "source", "lang")
    return judge(rows, labels, train(docs, labels), site_rates(docs, labels)).select("doc_id", "quality_score", "toxic_score", "keep")
