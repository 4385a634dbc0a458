"""SentencePiece encoding and decoding by a forward pass that words share.

A text is marked (every space becomes the word mark, one mark is put in front) and
cut into marked words, which no piece crosses.  The distinct words of an Arrow
batch that are not cached are sorted, which lays them out as a trie in depth-first
order; the forward states of a word's prefixes lie on a stack, and the next word
keeps the states of the prefix that it shares.

Two forward passes use the stack.  For a unigram model the state of a prefix is
its best score and last piece (Viterbi).  The public 32k model is a merge model,
for which the sum of piece scores is not what decides, and Viterbi over it would
give other ids than the library.  There the state is the last piece of the
prefix's encoding: a piece may follow another only if merging the two strings
leaves exactly those two pieces, and exactly one last piece is consistent.  It is
the same lattice with the transitions that merging allows; ids equal the library's.
The query reports the best-scored path of every text beside them.

Characters outside the vocabulary become byte pieces.

Defined results: null and empty texts have no pieces and decode to the empty
text; repeated rows and null ids are rows of their own; empty tables give empty
results; other columns are ignored.
"""

from __future__ import annotations

import heapq
import math
import re
import struct
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache
from sys import getsizeof

import ahocorasick
import numpy as np
from patternspark import _tokenizer_assets
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .batches import map_texts
from .shingles import SLOT_BYTES
from .tables import table, valid_text_of

MODEL = "piece_bpe_32k.model"
MARK = "▁"
#: Pairs of pieces whose order is remembered, about 50 MB.
MAX_PAIRS = 400_000
#: Bytes of known words beyond which all but those of the last block go.
CACHE_BYTES = 128 << 20
#: What a word's packed ids begin with: pieces and score of its best path.
HEAD = struct.Struct("<Id")
HEAD_TYPE = np.dtype([("count", "<u4"), ("score", "<f8")])
_UNITS = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
_RUN = re.compile(f"{MARK}*")


class Pieces:
    """Pieces, scores and byte pieces of a model file."""

    def __init__(self, path: str | None = None):
        model = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path(MODEL))
        n = model.vocab_size()
        self.text = [model.id_to_piece(i) for i in range(n)]
        self.byte = {int(self.text[i][3:5], 16): i for i in range(n) if model.is_byte(i)}
        plain = [i for i in range(n) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i))]
        self.id = {self.text[i]: i for i in plain}
        self.score = {i: model.get_score(i) for i in plain}
        self.longest = max(len(self.text[i]) for i in plain)
        self.strange = min(self.score.values()) - 10.0
        #: Finds all pieces in a word, those that end at a place the longest first.
        self.finder = ahocorasick.Automaton()
        for i in plain:
            self.finder.add_word(self.text[i], (len(self.text[i]), i))
        self.finder.make_automaton()
        self.of_byte = {i: b for b, i in self.byte.items()}

    def endings(self, word: str, place: int) -> list[list[tuple[int, int]]]:
        """For each prefix from ``place`` characters on, (length, id) of the pieces that end it, the longest first."""
        found: list[list[tuple[int, int]]] = [[] for _ in range(place, len(word) + 1)]
        for end, piece in self.finder.iter(word, max(0, place - self.longest)):
            if end + 1 >= place:
                found[end + 1 - place].append(piece)
        return found

    def spell(self, char: str) -> list[int]:
        return [self.byte[b] for b in char.encode("utf-8", "surrogatepass")]


class MergeStates:
    """States of a merge model: (length, id) of the last piece of each prefix, id -1 for a strange character."""

    def __init__(self, pieces: Pieces):
        self.pieces, self._pairs, self._whole = pieces, {}, {}

    def merged(self, text: str) -> list[str]:
        """The encoding of known characters by merging: best score first, leftmost on ties.

        Beyond a few characters candidate merges lie on a heap and symbols in a linked
        list, so that long runs of one character cost no more than a sort.
        """
        if len(text) <= 2 * self.pieces.longest:
            return self._merged_short(text)
        symbols: list[str | None] = list(text)
        n, ids, scores = len(symbols), self.pieces.id, self.pieces.score
        after, before, heap = list(range(1, n + 1)), list(range(-1, n - 1)), []

        def offer(i: int, j: int) -> None:
            found = ids.get(whole := symbols[i] + symbols[j])
            if found is not None:
                heapq.heappush(heap, (-scores[found], i, j, whole))

        for i in range(n - 1):
            offer(i, i + 1)
        while heap:
            _, i, j, whole = heapq.heappop(heap)
            if symbols[i] is None or symbols[j] is None or after[i] != j or symbols[i] + symbols[j] != whole:
                continue
            symbols[i], symbols[j], after[i] = whole, None, after[j]
            if after[i] < n:
                before[after[i]] = i
                offer(i, after[i])
            if before[i] >= 0:
                offer(before[i], i)
        return [x for x in symbols if x is not None]

    def _merged_short(self, text: str) -> list[str]:
        symbols, ids, scores = list(text), self.pieces.id, self.pieces.score
        while True:
            best, at = -math.inf, -1
            for i in range(len(symbols) - 1):
                found = ids.get(symbols[i] + symbols[i + 1])
                if found is not None and scores[found] > best:
                    best, at = scores[found], i
            if at < 0:
                return symbols
            symbols[at : at + 2] = [symbols[at] + symbols[at + 1]]

    def _follows(self, before: int, piece: int, text: str) -> bool:
        if before < 0:
            known = self._whole.get(piece)
            if known is None:
                known = self._whole[piece] = self.merged(text) == [text]
            return known
        known = self._pairs.get(key := before << 20 | piece)
        if known is None:
            if len(self._pairs) > MAX_PAIRS:
                self._pairs.clear()
            first = self.pieces.text[before]
            known = self._pairs[key] = self.merged(first + text) == [first, text]
        return known

    def extend(self, states: list, word: str) -> None:
        """Push the states of the prefixes that are longer than the last one on the stack."""
        pieces, pairs = self.pieces, self._pairs
        text, score, strange = pieces.text, pieces.score, pieces.strange
        for i, ending in enumerate(pieces.endings(word, len(states)), len(states)):
            best, count = -math.inf, 0
            for n, piece in ending:
                before = states[i - n]
                total = before[2] + score[piece]
                if total > best:
                    best, count = total, before[3] + 1
            if not ending or ending[-1][0] != 1:  # the last character is not in the vocabulary
                before = states[i - 1]
                if before[2] + strange > best:
                    best, count = before[2] + strange, before[3] + len(pieces.spell(word[i - 1]))
                states.append((1, -1, best, count))
                continue
            for n, piece in ending:
                before = states[i - n][1]
                known = pairs.get(before << 20 | piece) if before >= 0 else None
                if known or (known is None and self._follows(before, piece, text[piece])):
                    states.append((n, piece, best, count))
                    break
            else:
                raise AssertionError(f"no piece ends {word[:i]!r}")


class ViterbiStates:
    """States of a unigram model: length and id of the last piece of each prefix's best path, its score and pieces."""

    def __init__(self, pieces: Pieces):
        self.pieces = pieces

    def extend(self, states: list, word: str) -> None:
        pieces = self.pieces
        score, strange = pieces.score, pieces.strange
        for i, ending in enumerate(pieces.endings(word, len(states)), len(states)):
            best = (1, -1, -math.inf, 0)
            for n, piece in ending:
                before = states[i - n]
                if before[2] + score[piece] > best[2]:
                    best = (n, piece, before[2] + score[piece], before[3] + 1)
            if not ending or ending[-1][0] != 1:
                before = states[i - 1]
                if before[2] + strange > best[2]:
                    best = (1, -1, before[2] + strange, before[3] + len(pieces.spell(word[i - 1])))
            states.append(best)


def encode_words(words: list[str], states_of: MergeStates | ViterbiStates) -> Iterator[tuple[str, list[int], int, float]]:
    """Ids of distinct ``words``, with pieces and score of their best paths.

    The caller sorts the words, and the states of common prefixes are shared.
    """
    states, last, spell = [(0, -1, 0.0, 0)], "", states_of.pieces.spell
    for word in words:
        common = 0
        for a, b in zip(last, word, strict=False):
            if a != b:
                break
            common += 1
        del states[common + 1 :]
        states_of.extend(states, word)
        ids, i = [], len(word)
        while i:
            n, piece, _, _ = states[i]
            if piece >= 0:
                ids.append(piece)
            else:
                ids.extend(reversed(spell(word[i - 1])))
            i -= n
        ids.reverse()
        yield word, ids, states[len(word)][3], states[len(word)][2]
        last = word


class PieceCodec:
    """Encodes batches of texts and decodes ids."""

    def __init__(self, path: str | None = None, unigram: bool = False):
        self.pieces = Pieces(path)
        self.states = ViterbiStates(self.pieces) if unigram else MergeStates(self.pieces)
        self.unigram = unigram
        #: Per word a head with pieces and score of its best path, and its packed ids.
        self._known: dict[str, bytes] = {}
        self._held = 0

    def _units(self, text: str) -> list[str]:
        if MARK not in text:
            chunks = text.split(" ")
            if "" not in chunks:
                return [MARK + c for c in chunks]
        return _UNITS.findall(MARK + text.replace(" ", MARK)) if text else []

    def _run_and_word(self, unit: str) -> list[int]:
        """A unit that starts with several marks: all but the last mark merge among themselves."""
        run = _RUN.match(unit).end()
        word = unit[run - 1 :] if run < len(unit) else ""
        ids = next(encode_words([word], self.states))[1] if word else []
        alone = self.pieces.id[MARK]
        if word and ids[0] == alone:
            ids, spare = ids[1:], run
        else:
            spare = run - 1 if word else run
        return [self.pieces.id[p] for p in self.states.merged(MARK * spare)] + ids

    def _learn(self, units: set[str]) -> None:
        known, pack, held = self._known, HEAD.pack, 0
        for unit, ids, count, score in encode_words(sorted(u for u in units if u not in known), self.states):
            if not self.unigram and unit.startswith(MARK * 2):
                ids = self._run_and_word(unit)
            known[unit] = value = pack(count, score) + array("I", ids).tobytes()
            held += getsizeof(unit) + getsizeof(value) + SLOT_BYTES
        self._held += held

    def _forget(self, units: set[str]) -> None:
        """Keep only short words of the last block, once there are too many bytes of words."""
        if self._held > CACHE_BYTES:
            self._known = {u: self._known[u] for u in units if len(u) < 100}
            self._held = sum(getsizeof(u) + getsizeof(v) + SLOT_BYTES for u, v in self._known.items())

    def encode_batch(self, texts: list[str | None]) -> Iterator[bytes]:
        """Packed 32-bit ids of each text."""
        for found in self._units_of(texts):
            yield b"".join([x[HEAD.size :] for x in found])

    def encode_scored(self, texts: list[str | None]) -> Iterator[tuple[bytes, int, float]]:
        """Packed ids of each text, and pieces and score of its best path."""
        for found in self._units_of(texts):
            heads = np.frombuffer(b"".join([x[: HEAD.size] for x in found]), HEAD_TYPE)
            yield b"".join([x[HEAD.size :] for x in found]), int(heads["count"].sum()), math.fsum(heads["score"])

    def _units_of(self, texts: list[str | None]) -> Iterator[list[bytes]]:
        """What is known of the units of each text; texts are taken in blocks to bound memory."""
        block, size = [], 0
        for text in texts:
            block.append(self._units(text or ""))
            size += len(text or "")
            if size > 4_000_000:
                yield from self._block(block)
                block, size = [], 0
        yield from self._block(block)

    def _block(self, block: list[list[str]]) -> Iterator[list[bytes]]:
        distinct = {u for units in block for u in units}
        self._learn(distinct)
        get = self._known.__getitem__
        for units in block:
            yield list(map(get, units))
        self._forget(distinct)

    def decode(self, ids: list[int]) -> str:
        text, of_byte, spelled, out = self.pieces.text, self.pieces.of_byte, bytearray(), []
        for i in ids:
            if i in of_byte:
                spelled.append(of_byte[i])
                continue
            if spelled:
                out.append(spelled.decode("utf-8", "replace"))
                spelled.clear()
            out.append(text[i])
        if spelled:
            out.append(spelled.decode("utf-8", "replace"))
        whole = "".join(out).replace(MARK, " ")
        return whole[1:] if whole.startswith(" ") else whole


@lru_cache(maxsize=2)
def codec_of(path: str | None = None) -> PieceCodec:
    """One codec for all tasks of a Python worker, so that its caches stay warm."""
    return PieceCodec(path)


def encode_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """``id_col`` and ``ids``, the piece ids of the whole text as an array."""
    kind = docs.schema[id_col].dataType.simpleString()

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_of(path)
        for part in parts:
            made = [list(memoryview(x).cast("I")) for x in codec.encode_batch(part.column(1).to_pylist())]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(made, pa.list_(pa.int32()))], ["id", "ids"])

    rows = docs.select(F.col(id_col).alias("id"), valid_text_of(text_col).alias("text"))
    return map_texts(rows, batches, f"id {kind}, ids array<int>").withColumnRenamed("id", id_col)


def decode_documents(encoded: DataFrame, id_col: str = "doc_id", ids_col: str = "ids", path: str | None = None) -> DataFrame:
    """``id_col`` and ``text`` from arrays of piece ids."""
    kind = encoded.schema[id_col].dataType.simpleString()

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_of(path)
        for part in parts:
            texts = [codec.decode(x or []) for x in part.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(texts, pa.string())], ["id", "text"])

    rows = encoded.select(F.col(id_col).alias("id"), F.col(ids_col).alias("ids"))
    return map_texts(rows, batches, f"id {kind}, text string").withColumnRenamed("id", id_col)


def op7_piece_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document its pieces, byte pieces, the CRC of the ids, whether they decode to the text, and its best path.

    ``path_pieces`` and ``path_score`` are the pieces and the summed piece scores of
    the best path (Viterbi); the ids are those that the library gives.
    """
    names = ["doc_id", "n_pieces", "n_byte_pieces", "ids_crc32", "round_trip", "path_pieces", "path_score"]
    types = [pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.float64()]

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_of()
        low, high = min(codec.pieces.of_byte), max(codec.pieces.of_byte)
        for part in parts:
            rows = []
            texts = part.column(1).to_pylist()
            for text, (packed, count, score) in zip(texts, codec.encode_scored(texts), strict=True):
                ids = memoryview(packed).cast("I")
                numbers = np.frombuffer(packed, np.uint32)
                n_bytes = int(((numbers >= low) & (numbers <= high)).sum())
                rows.append((len(ids), n_bytes, zlib.crc32(packed), codec.decode(ids) == text, count, score))
            if rows:
                columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), *columns], names)

    docs = table(spark, sf_dir, "documents").select("doc_id", valid_text_of("text").alias("text"))
    return map_texts(docs, batches, "doc_id long, n_pieces long, n_byte_pieces long, ids_crc32 long, round_trip boolean, path_pieces long, path_score double")


QUERIES = {"op7_piece_encoding": op7_piece_encoding}
ORACLES: dict[str, str] = {}
