"""Language ID by a bidirectional gated recurrent network over bytes, trained here in numpy.

The network reads the bytes of the whole text, letters, marks, digits and space alike, in both
directions and labels every position. A text is read in windows of WINDOW bytes that overlap by
2 * MARGIN: the outer MARGIN positions of a window only bring the state into swing, and each byte
counts in one window. A document's probabilities are the mean of the labels of its letters' bytes
(ASCII letters and all bytes of other characters).

The network is fitted on a bounded sample: each language has an equal share of TRAIN_WINDOWS pieces
of LEARN bytes, at places given by a hash, from the learnable rows of smallest hash. One more label,
never predicted, is learned from NOISE drawn pieces: random letters, and random words of random
parts of Unicode. It takes probability from the languages where a text is in none of them. Rows
whose crc32 of the id modulo 4 is 2 are held out and never learned from; language, source and id
are no inputs of a prediction.

Cases: texts that are null or have no letter get `und` with score 0, as do all texts if there is
nothing to learn from; rows with a null id or language are not learned from; a null id is not held
out; repeated rows are labelled alike; very long texts are read in batches of bounded size; further
columns of the input are ignored.
"""

from __future__ import annotations

import re
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.llm.common import in_batches, materialize, release, schema_with, table, worker_state

TRAIN_WINDOWS, LEARN, NOISE = 6000, 64, 1500
WINDOW, MARGIN = 256, 16
#: Lengths of windows at a text's end are rounded up to this, so that windows of one length are read together.
ROUND = 32
#: Windows read at once.
ROWS = 1024
#: Most texts, and bytes of texts, that are taken from a batch of rows at once.
TEXTS, BYTES = 1024, 1 << 22
HIDDEN = 16
#: Share of right labels that may score under twice least_certain().
WRONGLY_GO = 0.0005
EPOCHS = 5
UNKNOWN, OTHER = "und", ""
ANY_LETTER = re.compile(r"[^\W\d_]")
#: Whether a byte counts: ASCII letters and bytes of all other characters.
COUNTS = np.array([b >= 128 or chr(b).isalpha() for b in range(256)], np.float32)


class Gru:
    """One direction: x is a byte, so its input weights are rows of a table."""

    def __init__(self, hidden: int, rng: np.random.Generator):
        self.h = hidden
        self.p = {
            "x": rng.normal(0, 0.3, (256, 3 * hidden)).astype(np.float32),
            "u": (rng.normal(0, 1, (hidden, 3 * hidden)) / np.sqrt(hidden)).astype(np.float32),
            "b": np.zeros(3 * hidden, np.float32),
        }

    def forward(self, x: np.ndarray, keep: bool = False):
        n, steps = x.shape
        h, k = np.zeros((n, self.h), np.float32), self.h
        out = np.empty((steps, n, k), np.float32)
        tape = []
        for t in range(steps):
            a = self.p["x"][x[:, t]] + self.p["b"]
            s = h @ self.p["u"]
            gates = 1 / (1 + np.exp(-(a[:, : 2 * k] + s[:, : 2 * k])))
            z, r = gates[:, :k], gates[:, k:]
            c = np.tanh(a[:, 2 * k :] + r * s[:, 2 * k :])
            if keep:
                tape.append((h, z, r, c, s[:, 2 * k :]))
            h = c + z * (h - c)
            out[t] = h
        return out, tape

    def backward(self, x: np.ndarray, tape: list, d_out: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients by backpropagation through time; d_out: of the loss by each step's output."""
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        d_h = np.zeros_like(d_out[0])
        for t in range(len(tape) - 1, -1, -1):
            h, z, r, c, sc = tape[t]
            d_h = d_h + d_out[t]
            d_c = d_h * (1 - z) * (1 - c * c)
            d_z = d_h * (h - c) * z * (1 - z)
            d_r = d_c * sc * r * (1 - r)
            d_a = np.concatenate([d_z, d_r, d_c], axis=1)
            d_s = np.concatenate([d_z, d_r, d_c * r], axis=1)
            g["u"] += h.T @ d_s
            g["b"] += d_a.sum(axis=0)
            np.add.at(g["x"], x[:, t], d_a)
            d_h = d_h * z + d_s @ self.p["u"].T
        return g

    def run(self, x: np.ndarray, v: np.ndarray, into: np.ndarray) -> None:
        """The same as forward, without a tape: x is (steps, rows), and every step's output times v
        is added to that step of `into` (steps, labels, rows). The outputs themselves, which take
        several times as much memory, are not kept."""
        k, (steps, n) = self.h, x.shape
        half = np.concatenate([np.full(2 * k, 0.5, np.float32), np.ones(k, np.float32)])  # sigmoid by tanh
        table, u = np.ascontiguousarray(((self.p["x"] + self.p["b"]) * half).T), np.ascontiguousarray((self.p["u"] * half).T)
        h, v = np.zeros((k, n), np.float32), np.ascontiguousarray(v.T)
        a, s = np.empty((3 * k, n), np.float32), np.empty((3 * k, n), np.float32)
        gates, c = a[: 2 * k], a[2 * k :]
        for t in range(steps):
            np.take(table, x[t], axis=1, out=a, mode="clip")
            np.matmul(u, h, out=s)
            gates += s[: 2 * k]
            np.tanh(gates, out=gates)
            gates *= 0.5
            gates += 0.5
            s[2 * k :] *= gates[k:]
            c += s[2 * k :]
            np.tanh(c, out=c)
            h -= c
            h *= gates[:k]
            h += c
            into[t] += v @ h


class ByteTagger:
    """Both directions and the output layer."""

    def __init__(self, labels: list[str], hidden: int = HIDDEN, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.labels = labels
        self.f, self.b = Gru(hidden, rng), Gru(hidden, rng)
        self.o = {"v": rng.normal(0, 0.2, (2 * hidden, len(labels))).astype(np.float32), "c": np.zeros(len(labels), np.float32)}

    def parameters(self) -> list[tuple[dict, str]]:
        return [(d, k) for d in (self.f.p, self.b.p, self.o) for k in d]

    def probabilities(self, x: np.ndarray, keep: bool = False):
        """(steps, rows, labels) for rows of equal length."""
        hf, tf = self.f.forward(x, keep)
        hb, tb = self.b.forward(x[:, ::-1], keep)
        both = np.concatenate([hf, hb[::-1]], axis=2)
        a = both @ self.o["v"] + self.o["c"]
        a = np.exp(a - a.max(axis=2, keepdims=True))
        return a / a.sum(axis=2, keepdims=True), both, tf, tb

    def gradients(self, x: np.ndarray, target: np.ndarray, weight: np.ndarray) -> tuple[float, list[np.ndarray]]:
        """Of the weighted cross entropy, summed over all positions."""
        p, both, tf, tb = self.probabilities(x, keep=True)
        loss = float(-(weight[None, :, None] * target[None] * np.log(p + 1e-9)).sum())
        d = (p - target[None]) * weight[None, :, None]
        k = self.f.h
        d_both = d @ self.o["v"].T
        gf = self.f.backward(x, tf, d_both[:, :, :k])
        gb = self.b.backward(x[:, ::-1], tb, d_both[::-1, :, k:])
        go = {"v": np.einsum("tnh,tnk->hk", both, d), "c": d.sum(axis=(0, 1))}
        return loss, [g[k] for g in (gf, gb, go) for k in g]

    def fit(self, pieces: list[bytes], target: np.ndarray, epochs: int = EPOCHS, rate: float = 0.01, batch: int = 256) -> None:
        """Learn from pieces of equal length in random batches; target: a label number by piece."""
        rng = np.random.default_rng(11)
        x = np.frombuffer(b"".join(pieces), np.uint8).reshape(len(pieces), -1)
        wanted = np.eye(len(self.labels), dtype=np.float32)[target]
        share = np.bincount(target, minlength=len(self.labels))[target].astype(np.float32)
        m = [np.zeros_like(d[k]) for d, k in self.parameters()]
        v = [np.zeros_like(d[k]) for d, k in self.parameters()]
        step, last = 0, epochs * -(-len(x) // batch)
        for _ in range(epochs):
            order = rng.permutation(len(x))
            for a in range(0, len(x), batch):
                ids = order[a : a + batch]
                weight = 1 / (share[ids] * (1 / share[ids]).sum() * x.shape[1])
                _, grads = self.gradients(x[ids], wanted[ids], weight)
                step += 1
                now = rate * (1 - step / (last + 1)) + 1e-4
                for (d, k), g, m_, v_ in zip(self.parameters(), grads, m, v, strict=True):
                    m_ += 0.1 * (g - m_)
                    v_ += 0.01 * (g * g - v_)
                    d[k] -= (now * (m_ / (1 - 0.9**step)) / (np.sqrt(v_ / (1 - 0.99**step)) + 1e-8)).astype(np.float32)

    def labelled(self, x: np.ndarray) -> np.ndarray:
        """(steps, labels, rows) of x (rows, steps), by the quick way."""
        x = np.ascontiguousarray(x.T)
        at = x.astype(np.intp)
        a = np.empty((len(x), len(self.labels), x.shape[1]), np.float32)
        a[:] = self.o["c"][None, :, None]
        self.f.run(at, self.o["v"][: self.f.h], a)
        self.b.run(at[::-1], self.o["v"][self.f.h :], a[::-1])
        a -= a.max(axis=1, keepdims=True)
        np.exp(a, out=a)
        a /= a.sum(axis=1, keepdims=True)
        return a

    def pooled(self, texts: list[str | None]) -> np.ndarray:
        """By text: sums of its counting positions' probabilities, and the number of these."""
        out = np.zeros((len(texts), len(self.labels) + 1))
        held: dict[int, list[tuple[int, bytes, int, int]]] = {}

        def read(length: int) -> None:
            some = held.pop(length)
            x = np.frombuffer(b"".join(w.ljust(length) for _, w, _, _ in some), np.uint8).reshape(len(some), length)
            place = np.arange(length)
            own = (place >= np.array([a for _, _, a, _ in some])[:, None]) & (place < np.array([b for _, _, _, b in some])[:, None])
            mask = np.ascontiguousarray((COUNTS[x] * own).T)
            sums = np.einsum("tln,tn->nl", self.labelled(x), mask)
            np.add.at(out, [k for k, _, _, _ in some], np.column_stack([sums, mask.sum(axis=0)]))

        for k, t in enumerate(texts):
            raw = (t or "").encode()
            at, begin = 0, 0
            while begin < len(raw):  # begin: the first byte that has not counted yet
                end = len(raw) if len(raw) <= at + WINDOW else at + WINDOW - MARGIN
                part = raw[at : at + WINDOW]
                length = min(WINDOW, -(-len(part) // ROUND) * ROUND)
                held.setdefault(length, []).append((k, part, begin - at, end - at))
                if len(held[length]) >= ROWS:
                    read(length)
                begin, at = end, end - MARGIN
        for length in list(held):
            read(length)
        return out


def hash_limit(share: float) -> int:
    """The 64-bit hash that so large a share of hashes does not exceed."""
    return min(int(-(2**63) + share * 2**64), 2**63 - 1)


def noise(n: int, seed: int = 5) -> list[bytes]:
    """Pieces of LEARN bytes in no language: every other one of ASCII letters."""
    rng, out = np.random.default_rng(seed), []
    for k in range(n):
        base, width = (97, 26) if k % 2 else (int(rng.integers(0x100, 0xFF00)), int(rng.integers(20, 200)))
        letters = [chr(base + int(x)) for x in rng.integers(0, width, LEARN)]
        for at in np.cumsum(rng.integers(2, 12, LEARN)):
            if at < LEARN:
                letters[at] = " "
        raw = "".join(letters).encode(errors="ignore").ljust(2 * LEARN)
        out.append(raw[: LEARN])
    return out


def held_out() -> F.Column:
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(4)) == 2, F.lit(False))


def train(docs: DataFrame, train_windows: int = TRAIN_WINDOWS) -> ByteTagger | None:
    """Fit on the bounded sample that the module's text names; None if no row can be learned from."""
    usable = docs.where(~held_out() & F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}"))
    usable = usable.select(F.col("lang").cast("string").alias("lang"), F.xxhash64("doc_id").alias("h"), F.col("text").cast("string").alias("text"))
    sizes = {r.lang: r.n for r in usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(train_windows).collect()}
    if not sizes:
        return None
    labels = sorted(sizes)
    share = max(1, train_windows // len(labels))
    # so few rows of each language by their hash, about twice as many as are wanted
    few = F.lit(False)
    for x, n in sizes.items():
        few = F.when(F.col("lang") == x, F.col("h") <= hash_limit(2 * share / n)).otherwise(few)
    sample = usable.where(few)
    raw = F.col("text").cast("binary")
    piece = lambda seed: F.substring(raw, (F.pmod(F.xxhash64("h", F.lit(seed)), F.greatest(F.octet_length(raw) - LEARN + 1, F.lit(1))) + 1).cast("int"), F.lit(LEARN))
    rows = sample.select("lang", "h", F.posexplode(F.array(*map(piece, range(8)))).alias("turn", "piece")).orderBy("turn", "h", "lang", "piece").limit(4 * len(labels) * share).collect()
    place, taken = {x: k for k, x in enumerate(labels)}, dict.fromkeys(labels, 0)
    pieces, target = [], []
    for r in rows:
        if taken[r.lang] < share:
            taken[r.lang] += 1
            pieces.append(bytes(r.piece).ljust(LEARN))
            target.append(place[r.lang])
    model = ByteTagger([*labels, OTHER])
    model.fit(pieces + noise(NOISE), np.array(target + [len(labels)] * NOISE))
    release()
    return model


def slices(column: pa.Array, rows: int = TEXTS, size: int = BYTES) -> list[tuple[int, int]]:
    """Begin and length of parts of a column of texts: so many rows and bytes at most, one row at least."""
    out, begin, held = [], 0, 0
    for k, n in enumerate(pc.fill_null(pc.binary_length(column), 0).to_pylist()):
        if k > begin and (k - begin == rows or held + n > size):
            out.append((begin, k - begin))
            begin, held = k, 0
        held += n
    return [*out, (begin, len(column) - begin)] if len(column) else out


def label(docs: DataFrame, model: ByteTagger | None) -> DataFrame:
    """docs with lang_pred and score: one narrow pass."""
    key, at = f"langid:{uuid.uuid4().hex}", docs.columns.index("text")
    schema = schema_with(docs, lang_pred="string", score="double")

    def work(batches):
        tagger = model and worker_state(key, lambda: model)
        for batch in batches:
            labels, scores = [], []
            for a, n in slices(batch.column(at)):
                some = batch.column(at).slice(a, n).to_pylist()
                lettered = [t is not None and ANY_LETTER.search(t) is not None for t in some]
                sums = tagger.pooled([t if y else None for t, y in zip(some, lettered, strict=True)]) if tagger else [None] * len(some)
                for s, y in zip(sums, lettered, strict=True):
                    if s is None or not y:
                        labels.append(UNKNOWN)
                        scores.append(0.0)
                        continue
                    p = s[: len(tagger.labels) - 1] / s[-1]
                    labels.append(tagger.labels[int(p.argmax())])
                    scores.append(float(min(p.max(), 1.0)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(labels, pa.string()), pa.array(scores, pa.float64())], names=[*batch.schema.names, "lang_pred", "score"])

    return in_batches(docs, work, schema)


def least_certain(docs: DataFrame, model: ByteTagger, share: float = WRONGLY_GO, labelled: DataFrame | None = None) -> float:
    """Half of the score that all but a share of the rightly labelled held-out rows reach; at least a
    fifth above an even mix of the labels. labelled: docs as label() gives them, if they are stored."""
    if labelled is None:
        labelled = materialize(label(docs.where(held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull()), model).select("doc_id", "lang", "lang_pred", "score"), "labelled")
    right = labelled.where(held_out() & (F.col("lang").cast("string") == F.col("lang_pred"))).select("score")
    place = share * max(right.count() - 1, 0)  # by the order of scores, maybe between two rows
    lowest = [r.score for r in right.orderBy("score").limit(int(place) + 2).collect()][int(place) :]
    found = lowest[0] + (lowest[-1] - lowest[0]) * (place - int(place)) if lowest else 0.0
    return max(found / 2, 1.2 / len(model.labels))


def predict(docs: DataFrame, model: ByteTagger | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("string").alias("text"))
    return label(rows, model).drop("text")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, train(docs))
