"""Exact merge-type (BPE) encoding for sentencepiece models by backtracking.

A greedy scan takes the longest vocabulary match at each position (all matches come from one
Aho-Corasick pass); a token may follow another only if merging their joined text anew gives the
same two tokens. A position from which no token can go on is marked in a bitfield and never
entered again. The valid token sequence of a text is unique, so the first complete path is the
library's own result.

Cases: a null text is an empty text (end id only); empty texts give only the end id; characters
outside the vocabulary become byte pieces; repeated rows are encoded once each; further columns
of the input are ignored.
"""

from __future__ import annotations

import hashlib

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from prefsearch.llm.common import releasing, table, worker_state

SPACE = "▁"
#: Entries that a worker's word caches hold before they are emptied.
CACHE_WORDS = 500_000


class PieceCodec:
    """Encoder and decoder for one BPE model with byte fallback and an identity normaliser."""

    def __init__(self, model_path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=model_path)
        size = model.get_piece_size()
        plain = [i for i in range(size) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i))]
        self.text = {i: model.id_to_piece(i) for i in plain}
        self.id = {p: i for i, p in self.text.items()}
        self.score = {p: model.get_score(i) for p, i in self.id.items()}
        self.byte = [model.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.byte_of = {i: b for b, i in enumerate(self.byte)}
        self.end = model.eos_id()
        self.automaton = ahocorasick.Automaton()
        for p, i in self.id.items():
            if set(p) != {SPACE} or len(p) == 1:  # runs of spaces are handled by rule
                self.automaton.add_word(p, (len(p), i))
        self.automaton.make_automaton()
        self.run = max(len(p) for p in self.id if set(p) == {SPACE})
        self.newline_is_byte = "\n" not in self.id
        self.pairs: dict[tuple[int, int], bool] = {}
        self.spines: dict[tuple[str, int], list[tuple[str, float]]] = {}
        #: Two characters that no piece holds side by side never merge: a word is cut there.
        self.joined = {a + b for p in self.id for a, b in zip(p, p[1:], strict=False)}
        self.plain = {i: p.replace(SPACE, " ") for i, p in self.text.items()}
        self.parts: dict[str, list[int]] = {}
        self.after_space = _Words(lambda w: self._render(self._spaces_and_word(1, w)))
        self.bare = _Words(lambda w: self._render(self.word(w)))

    # -- encoding ---------------------------------------------------------------------------
    def remerge(self, text: str, made: list | None = None) -> list[str]:
        """Merge single characters, best score first and leftmost among equals."""
        parts = list(text)
        while True:
            best, at = None, -1
            for k in range(len(parts) - 1):
                s = self.score.get(parts[k] + parts[k + 1])
                if s is not None and (best is None or s > best):
                    best, at = s, k
            if at < 0:
                return parts
            if made is not None:
                made.append((at, best, parts[at], parts[at + 1]))
            parts[at : at + 2] = [parts[at] + parts[at + 1]]

    def spine(self, piece: str, side: int) -> list[tuple[str, float]]:
        """The piece's outermost part at each moment of its own merging (side 0: leftmost, -1:
        rightmost), with the score of the merge that ends that moment."""
        known = self.spines.get((piece, side))
        if known is None:
            made: list[tuple[int, float, str, str]] = []
            self.remerge(piece, made)
            known, left = [], len(piece)
            for at, score, a, b in made:
                if at == (0 if side == 0 else left - 2):
                    known.append((a if side == 0 else b, score))
                left -= 1
            known.append((piece, float("-inf")))
            self.spines[piece, side] = known
        return known

    def compatible(self, left: int, right: int) -> bool:
        """Whether merging both texts anew, side by side, keeps the two apart: no part that
        borders from the left merges with one from the right before either is merged away."""
        known = self.pairs.get((left, right))
        if known is None:
            if len(self.pairs) > CACHE_WORDS:
                self.pairs.clear()
            ending, beginning = self.spine(self.text[left], -1), self.spine(self.text[right], 0)
            i = j = 0
            known = True
            while known:
                (a, until_a), (b, until_b) = ending[i], beginning[j]
                across = self.score.get(a + b)
                if across is not None and across > until_a and across >= until_b:
                    known = False
                elif until_a >= until_b:
                    i += 1
                else:
                    j += 1
                if i == len(ending) or j == len(beginning):
                    break
            self.pairs[left, right] = known
        return known

    def _known(self, text: str) -> list[int]:
        """Ids of a text whose characters are all pieces."""
        n = len(text)
        starting: list[list[tuple[int, int]]] = [[] for _ in range(n)]
        for last, (length, piece) in self.automaton.iter(text):
            starting[last - length + 1].append((length, piece))
        failed = 0
        path: list[tuple[int, int, int]] = []  # position, piece, index among the matches there
        at, k = 0, len(starting[0]) - 1 if n else -1
        while at < n:
            while k >= 0:
                length, piece = starting[at][k]
                if not failed >> (at + length) & 1 and (not path or self.compatible(path[-1][1], piece)):
                    break
                k -= 1
            if k >= 0:
                path.append((at, piece, k))
                at += length
                k = len(starting[at]) - 1 if at < n else -1
            else:
                failed |= 1 << at
                at, _, k = path.pop()
                k -= 1
        return [p for _, p, _ in path]

    def word(self, text: str) -> list[int]:
        """Ids of a text without inner runs of spaces."""
        joined, parts, out, begin = self.joined, self.parts, [], 0
        cuts = [k for k, ab in enumerate(map(str.__add__, text, text[1:]), 1) if ab not in joined]
        for k in [*cuts, len(text)]:
            part = text[begin:k]
            ids = parts.get(part)
            if ids is None:
                ids = parts[part] = self._known(part) if len(part) > 1 or part in self.id else [self.byte[b] for b in part.encode()]
            out += ids
            begin = k
        return out

    def _spaces_and_word(self, spaces: int, word: str) -> list[int]:
        """A run of spaces and what follows: the last one belongs to the word if it merges with
        it; the rest form pieces from the left, as all of these have the same lowest score."""
        tail = self.word(SPACE + word)
        if tail[0] == self.id[SPACE]:
            tail = tail[1:]
        else:
            spaces -= 1
        full, rest = divmod(spaces, self.run)
        return [self.id[SPACE * self.run]] * full + [self.id[p] for p in self.remerge(SPACE * rest)] + tail

    def encode(self, text: str | None) -> list[int]:
        """Ids of a whole text, the end id last."""
        return list(map(int, self.render(text)[0].split()))

    # -- decoding ---------------------------------------------------------------------------
    def pieces_to_text(self, ids: list[int]) -> str:
        plain, out, raw = self.plain, [], bytearray()
        for i in ids:
            if i in self.byte_of:
                raw.append(self.byte_of[i])
                continue
            if raw:
                out.append(raw.decode("utf-8", "replace"))
                raw.clear()
            out.append(plain.get(i, ""))
        if raw:
            out.append(raw.decode("utf-8", "replace"))
        return "".join(out)

    def decode(self, ids: list[int]) -> str:
        """Text of the ids; the space that encoding puts before a text is taken off."""
        text = self.pieces_to_text(ids)
        return text[1:] if text[:1] == " " else text

    # -- whole texts ------------------------------------------------------------------------
    def _render(self, ids: list[int]) -> tuple[str, str]:
        return " ".join(map(str, ids)) + " " if ids else "", self.pieces_to_text(ids)

    def render(self, text: str | None) -> tuple[str, str]:
        """Decimal ids (joined by one space) and decoded text. Words are encoded once each: no
        piece has a space after another character, and unknown characters stand alone, so the
        parts between spaces and line ends are independent."""
        if not text:
            return str(self.end), ""
        for held in (self.after_space, self.bare):
            if len(held[0]) > CACHE_WORDS:
                held.clear()
        if len(self.parts) > CACHE_WORDS:
            self.parts.clear()
        (sp_ids, sp_text), (bare_ids, bare_text) = self.after_space, self.bare
        newline = f"{self.byte[10]} "
        ids: list[str] = []
        texts: list[str] = []
        lines = (" " + text.replace(SPACE, " ")).split("\n") if self.newline_is_byte else [" " + text.replace(SPACE, " ")]
        for k, line in enumerate(lines):
            if k:
                ids.append(newline)
                texts.append("\n")
            words = line.split(" ")
            first = words[0]
            if first:
                ids.append(bare_ids[first])
                texts.append(bare_text[first])
            del words[0]
            if "" not in words:
                ids.extend(map(sp_ids.__getitem__, words))
                texts.extend(map(sp_text.__getitem__, words))
                continue
            spaces = 0
            for w in [*words, None]:
                spaces += w is not None
                if w or (w is None and spaces):
                    a, b = self._render(self._spaces_and_word(spaces, w or "")) if spaces > 1 or not w else (sp_ids[w], sp_text[w])
                    ids.append(a)
                    texts.append(b)
                    spaces = 0
        decoded = "".join(texts)
        return "".join(ids) + str(self.end), decoded[1:] if decoded[:1] == " " else decoded


class _Words(tuple):
    """Two dictionaries (ids and text by word) that fill themselves on a miss."""

    def __new__(cls, make):
        class Held(dict):
            def __missing__(held, word):
                both = make(word)
                for d, x in zip(pair, both, strict=True):
                    dict.__setitem__(d, word, x)
                return held[word]

        pair = (Held(), Held())
        return super().__new__(cls, pair)

    def clear(self):
        for d in self:
            d.clear()


def encode_documents(docs: DataFrame, model_path: str, with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids (array, optional), decoded, and both digests, one row per input row.

    One narrow pass: no shuffle, and memory of one Arrow batch plus the bounded word caches.
    """

    def work(batches):
        codec = worker_state(f"pieces:{model_path}", lambda: PieceCodec(model_path))
        for batch in batches:
            rows = {"doc_id": batch.column(0), "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
            ids_out, text_out = [], []
            for text in batch.column(1):
                ids, decoded = codec.render(text.as_py())
                rows["n_tokens"].append(ids.count(" ") + 1)
                rows["ids_sha256"].append(hashlib.sha256(ids.encode()).hexdigest())
                rows["decoded_sha256"].append(hashlib.sha256(decoded.encode()).hexdigest())
                if with_ids:
                    ids_out.append([int(i) for i in ids.split()])
                    text_out.append(decoded)
            if with_ids:
                rows |= {"ids": pa.array(ids_out, pa.list_(pa.int32())), "decoded": pa.array(text_out, pa.string())}
            yield pa.RecordBatch.from_pydict(rows)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>, decoded string" * with_ids
    return docs.selectExpr("cast(doc_id as long) doc_id", "cast(text as string) text").mapInArrow(releasing(work), schema)


def op2_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from prefsearch import _tokenizer_assets

    return encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"), with_ids=False)
