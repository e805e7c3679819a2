"""Packing by minimum bin slack.

Documents longer than a window give whole windows; what remains of each document is one piece.
Only the histogram of piece lengths (at most `capacity` numbers, whatever the input) decides the
packing: a seed length opens a window, a bitset subset-sum table over the other lengths finds the
multiset whose sum comes closest to the window's capacity, counts are read back from the table,
and the window is repeated while all of its lengths last. Windows that stay emptier than SLACK
allows (no lengths left that fit) are given up: their pieces are strung together and cut at the
window's borders. Pieces find their window by their rank among the pieces of equal length, so no
task ever holds a group of unbounded size.

Cases: null text counts as empty (its only token is the end id); repeated rows are packed once
each; null doc_id is kept; further columns of the input are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import re
import zlib
from array import array

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from prefsearch.llm.common import in_batches, materialize, table, worker_state

CAPACITY = 2048
END_ID = 1
#: A window may lack one part in so many; a window filled to a power of two lacks nothing.
SLACK = 64
#: Rank groups of one length; they spread a length that a third of all pieces share.
BUCKETS = 256
CACHE_WORDS = 250_000


#: A word of Latin letters and what may follow it: here the tokenizer's own rules cut between
#: letters and marks, and its lower-casing is the plain one.
LATIN = re.compile("([A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+)([.,;:!?()|#$%&*\"-]*)")


def byte_letters() -> list[str]:
    """The visible character that stands for each byte in byte-level models: printable bytes for
    themselves, the others in turn for the characters from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(rest)) for b in range(256)]


class WordIds:
    """Ids of whole texts as little-endian 32-bit bytes. White space always separates words of
    this tokenizer, so each distinct word is tokenized once."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)

        merge = tokenizer.model.tokenize
        visible = {b: c for b, c in enumerate(byte_letters())}

        class Other(dict):
            """What is no Latin word with marks takes the tokenizer's whole way."""

            def __missing__(self, word):
                ids = tokenizer.encode(word, add_special_tokens=False).ids if word else ()
                out = self[word] = array("I", ids).tobytes()
                return out

        other = Other()

        class Held(dict):
            """Latin words by their lower-case form, whose bytes go to the merging model as they are."""

            def __missing__(self, word):
                whole = LATIN.fullmatch(word)
                if whole is None:
                    out = other[word]
                else:
                    letters, marks = whole.groups()
                    lower = letters.lower()
                    if lower != word:
                        out = self[lower] + other[marks] if marks else self[lower]
                    else:
                        text = word if word.isascii() else word.encode().decode("latin-1").translate(visible)
                        out = array("I", [t.id for t in merge(text)]).tobytes()
                self[word] = out
                return out

        self.held, self.other = Held(), other

    def __call__(self, text: str | None) -> bytes:
        for held in (self.held, self.other):
            if len(held) > CACHE_WORDS:
                held.clear()
        return b"".join(map(self.held.__getitem__, (text or "").replace("\n", " ").split(" ")))


def document_pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens (and ids): whole windows and one remainder."""

    def work(batches):
        tokenize = worker_state(f"words:{tokenizer_path}", lambda: WordIds(tokenizer_path))
        tail = END_ID.to_bytes(4, "little")
        for batch in batches:
            out: dict[str, list] = {k: [] for k in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "ids")}
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = tokenize(text.as_py()) + tail
                n = len(ids) // 4
                for start in range(0, n, capacity):
                    piece = ids[4 * start : 4 * (start + capacity)]
                    for k, v in zip(out, (doc, start, len(piece) // 4, zlib.crc32(piece), n, piece), strict=True):
                        if k != "ids" or with_ids:
                            out[k].append(v)
            columns = [pa.array(out[k], pa.int64()) for k in list(out)[:5]] + [pa.array(out["ids"], pa.binary())] * with_ids
            yield pa.RecordBatch.from_arrays(columns, names=list(out)[: 5 + with_ids])

    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * with_ids
    return in_batches(docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text"), work, schema)


def closest_fill(counts: dict[int, int], target: int) -> dict[int, int]:
    """The multiset of lengths (each at most counts[length] times) with the largest sum up to
    target. Longer lengths go first; the table stops growing once target itself is reached."""
    reach, window, layers = 1, (1 << (target + 1)) - 1, []
    for length in sorted((x for x in counts if x <= target and counts[x]), reverse=True):
        left, step = min(counts[length], target // length), 1
        while left:
            take = min(step, left)
            layers.append((length, take, reach))
            reach |= (reach << (length * take)) & window
            left, step = left - take, step * 2
        if reach >> target:
            break
    at, used = reach.bit_length() - 1, {}
    for length, take, before in reversed(layers):
        if not before >> at & 1:
            used[length] = used.get(length, 0) + take
            at -= length * take
    return used


def plan_windows(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, dict[int, int]]]:
    """(repetitions, lengths with counts) of all windows. The seed of a window is the longest
    length left, or one that is far more frequent than the others while such a one is left."""
    left = {k: v for k, v in counts.items() if v}
    plan = []
    while left:
        most = max(left, key=lambda x: (left[x], x))
        seed = most if left[most] * len(left) > 4 * sum(left.values()) else max(left)
        left[seed] -= 1
        used = closest_fill(left, capacity - seed)
        left[seed] += 1
        used[seed] = used.get(seed, 0) + 1
        times = min(left[x] // n for x, n in used.items())
        plan.append((times, used))
        for x, n in used.items():
            left[x] -= n * times
            if not left[x]:
                del left[x]
    return plan


def _intervals(plan: list[tuple[int, dict[int, int]]], capacity: int) -> tuple[dict[int, list[tuple[int, int, int, int, int]]], bool]:
    """By length: (first rank, end rank, first window, pieces in a window, offset of the first), and
    whether pieces are strung together: those have 0 pieces in a window and a place in the string."""
    out: dict[int, list[tuple[int, int, int, int, int]]] = {}
    strung: dict[int, int] = {}
    window = 0

    def add(length: int, n: int, first_window: int, in_window: int, offset: int) -> None:
        held = out.setdefault(length, [])
        first = held[-1][1] if held else 0
        held.append((first, first + n, first_window, in_window, offset))

    for times, used in plan:
        total = sum(x * n for x, n in used.items())
        if capacity - total > capacity // SLACK and total & (total - 1):
            for x, n in used.items():
                strung[x] = strung.get(x, 0) + n * times
            continue
        offset = 0
        for length in sorted(used, reverse=True):
            add(length, used[length] * times, window, used[length], offset)
            offset += used[length] * length
        window += times
    at = 0
    for length in sorted(strung, reverse=True):
        add(length, strung[length], window, 0, at)
        at += strung[length] * length
    return out, bool(strung)


def place(pieces: DataFrame, capacity: int = CAPACITY, order: tuple[str, ...] = ("doc_id", "start", "ids_crc32")) -> tuple[DataFrame, bool]:
    """Pieces (with start and length, 1 to capacity) with sequence_id, offset and cut: how many ids
    were cut off in front (null: the piece is whole); start and length are those of the part. And
    whether any piece can be cut at all."""
    spark = pieces.sparkSession
    held = pieces.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(BUCKETS)).cast("int"))
    counts = held.groupBy("length", "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    histogram = {r.length: r.n for r in counts.groupBy("length").agg(F.sum("_n").alias("n")).collect()}  # capacity rows at most
    ranges, cutting = _intervals(plan_windows(histogram, capacity), capacity)
    schema = "length long, _ranges array<struct<f:long,e:long,w:long,n:long,o:long>>"
    windows = spark.createDataFrame(sorted(ranges.items()), schema)
    before = counts.select(
        "length",
        "_bucket",
        (F.sum("_n").over(Window.partitionBy("length").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1))).alias("_before"),
    )
    ranked = held.withColumn("_at", F.row_number().over(Window.partitionBy("length", "_bucket").orderBy(*order)) - 1)
    part = f"""
    CASE WHEN _r.n > 0 THEN array(named_struct('cut', cast(null as bigint), 'len', length, 'seq', _r.w + (_rank - _r.f) div _r.n, 'off', _r.o + ((_rank - _r.f) % _r.n) * length))
         WHEN _s % {capacity} + length <= {capacity} THEN array(named_struct('cut', cast(null as bigint), 'len', length, 'seq', _r.w + _s div {capacity}, 'off', _s % {capacity}))
         ELSE array(named_struct('cut', 0L, 'len', {capacity} - _s % {capacity}, 'seq', _r.w + _s div {capacity}, 'off', _s % {capacity}),
                    named_struct('cut', {capacity} - _s % {capacity}, 'len', length - ({capacity} - _s % {capacity}), 'seq', _r.w + _s div {capacity} + 1, 'off', 0L)) END"""
    placed = (
        ranked.join(before, ["length", "_bucket"])
        .withColumn("_rank", F.col("_at") + F.coalesce("_before", F.lit(0)))
        .join(F.broadcast(windows), "length")  # one row a length: bounded by capacity
        .withColumn("_r", F.expr("filter(_ranges, x -> _rank >= x.f and _rank < x.e)[0]"))
        .withColumn("_s", F.expr("_r.o + (_rank - _r.f) * length"))
        .withColumn("_p", F.explode(F.expr(part)))
    )
    rest = [c for c in pieces.columns if c not in ("start", "length")]
    return placed.select(*rest, F.col("start").alias("piece"), (F.col("start") + F.coalesce("_p.cut", F.lit(0))).alias("start"), F.col("_p.len").alias("length"), F.col("_p.seq").alias("sequence_id"), F.col("_p.off").alias("offset"), F.col("_p.cut").alias("cut")), cutting


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """Tokenize and pack; one row per piece. Documents of pieces that had to be cut are tokenized
    once more, for the checksums of the parts."""
    placed, cutting = place(materialize(document_pieces(docs, tokenizer_path, capacity, with_ids), "pieces"), capacity)
    columns = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", *["ids"] * with_ids, "sequence_id", "offset"]
    whole = placed.where("cut IS NULL").select(columns)
    if not cutting:
        return whole
    parts = placed.where("cut IS NOT NULL").drop("ids")
    owners = materialize(parts.select(F.col("doc_id").alias("owner")).distinct(), "owners")  # of known size from here on
    again = docs.select("doc_id", "text").join(owners, F.col("doc_id").eqNullSafe(F.col("owner")), "left_semi")
    known = document_pieces(again, tokenizer_path, capacity, True).select(F.col("doc_id").alias("d"), F.col("start").alias("s"), F.col("ids_crc32").alias("c"), "ids").dropDuplicates(["d", "s", "c"])
    same = F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("piece") == F.col("s")) & (F.col("ids_crc32") == F.col("c"))
    cut = parts.join(known, same).withColumn("ids", F.expr("substring(ids, cast(4 * cut + 1 as int), cast(4 * length as int))"))
    return whole.unionByName(cut.withColumn("ids_crc32", F.crc32("ids")).select(columns))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from prefsearch import _tokenizer_assets

    return pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
