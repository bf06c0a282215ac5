"""Byte-level BPE encoding and decoding by ranks, batched in numpy.

A text is cut into pieces by the pattern. Pieces not met before in the batch's memory go, by length, into padded matrices, a row a
piece and a column a byte's token. In each round every row merges its leftmost pair of least rank; ranks come from one
hashed table of token pairs for all rows at once, then the rows are compacted by one column. A row is done when no pair has a rank.
Pieces of over LONGEST bytes, where a round per merge would cost the square of the length, take the same merges in
the same order from a heap.

Decoding gathers each id's bytes. The vocabulary is read from the path that the caller names, on the driver, and
broadcast (its size is that of the file); nothing of it is stored here.

Cases: a null or empty text has no tokens; invalid surrogates cannot occur in Spark's strings; texts are encoded whole;
rows that repeat are encoded alike; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from lexdep.llm.arrow_text import as_text, blocks, column, map_arrow, ragged

#: Longest piece, in bytes, that goes through the matrices.
LONGEST = 128
#: Pieces that a worker remembers; it starts anew beyond.
MOST_PIECES = 250_000
#: Cells of one padded matrix.
MATRIX_CELLS = 1 << 18
NO_RANK = np.int32(2**31 - 1)
#: Reserved token that stands for padding.
PAD = -1


@dataclass
class Vocabulary:
    """Tokens by id, and the hashed table from a pair of ids to the id of their joint bytes."""

    tokens: list[bytes]
    pattern: str
    _tables: dict = field(default_factory=dict, repr=False)

    def __getstate__(self):
        return {"tokens": self.tokens, "pattern": self.pattern, "_tables": {}}

    def table(self, name: str):
        if not self._tables:
            self._build()
        return self._tables[name]

    def _build(self) -> None:
        ids = {t: i for i, t in enumerate(self.tokens)}
        pairs = [(ids[t[:k]], ids[t[k:]], i) for i, t in enumerate(self.tokens) for k in range(1, len(t)) if t[:k] in ids and t[k:] in ids]
        bits = max(4, int(np.ceil(np.log2(len(pairs) * 2 + 1))))
        slots = np.full(1 << bits, -1, np.int64)
        ranks = np.full(1 << bits, NO_RANK, np.int32)
        table = np.array(pairs, np.int64).reshape(-1, 3)
        keys = (table[:, 0] << 32) | table[:, 1]
        left = np.arange(len(keys))
        probe = 0
        while len(left):  # open addressing, all pairs that still look for a slot at once
            at = (_hash(keys[left], bits) + probe) & ((1 << bits) - 1)
            free = slots[at] < 0
            slots[at[free]] = keys[left[free]]
            won = slots[at] == keys[left]
            ranks[at[won]] = table[left[won], 2]
            left, probe = left[~won], probe + 1
        lengths = np.fromiter(map(len, self.tokens), np.int64, len(self.tokens))
        words = [b"%d " % i for i in range(len(self.tokens))]
        word_lengths = np.fromiter(map(len, words), np.int64, len(words))
        starts = lambda n: np.concatenate(([0], np.cumsum(n)[:-1]))
        self._tables |= {
            "bits": bits, "slots": slots, "ranks": ranks, "probes": probe, "split": regex.compile(self.pattern).findall,
            "byte": np.array([ids[bytes([b])] for b in range(256)], np.int32), "ids": ids,
            "bytes": np.frombuffer(b"".join(self.tokens), np.uint8), "byte_start": starts(lengths), "byte_len": lengths,
            "digits": np.frombuffer(b"".join(words), np.uint8), "digit_start": starts(word_lengths), "digit_len": word_lengths,
        }

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, NO_RANK where it has none."""
        bits, slots, ranks = self.table("bits"), self.table("slots"), self.table("ranks")
        keys = (left.astype(np.int64) << 32) | right.astype(np.int64)
        keys[(left < 0) | (right < 0)] = -2
        at = _hash(keys, bits)
        held = slots[at]
        out = np.where(held == keys, ranks[at], NO_RANK)
        open_ = np.flatnonzero((held != keys) & (held >= 0) & (keys >= 0))
        for probe in range(1, self.table("probes") + 1):
            if not len(open_):
                break
            at = (_hash(keys[open_], bits) + probe) & ((1 << bits) - 1)
            held = slots[at]
            hit = held == keys[open_]
            out[open_[hit]] = ranks[at[hit]]
            open_ = open_[~hit & (held >= 0)]
        return out


def _hash(keys: np.ndarray, bits: int) -> np.ndarray:
    return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)).astype(np.int64)


def read_vocabulary(path: str, pattern: str) -> Vocabulary:
    """A rank file: a line a token, its bytes in base 64 and its rank; ranks count from 0."""
    with open(path, "rb") as lines:
        ranked = sorted((int(rank), base64.b64decode(token)) for token, rank in map(bytes.split, filter(None, map(bytes.strip, lines))))
    if [r for r, _ in ranked] != list(range(len(ranked))):
        raise ValueError("ranks do not count from 0")
    return Vocabulary([t for _, t in ranked], pattern)


def merge_rows(tokens: np.ndarray, vocabulary: Vocabulary) -> np.ndarray:
    """tokens: rows of byte tokens, padded at the right by PAD; returns the rows after all merges, padded alike."""
    n, width = tokens.shape
    out = np.full((n, width), PAD, np.int32)
    row = np.arange(n)
    ranks = vocabulary.rank(tokens[:, :-1].ravel(), tokens[:, 1:].ravel()).reshape(n, width - 1) if width > 1 else np.full((n, 1), NO_RANK)
    while len(row):
        at = ranks.argmin(1)  # the leftmost of the least
        least = ranks[np.arange(len(row)), at]
        done = least == NO_RANK
        if done.any():
            out[row[done], : tokens.shape[1]] = tokens[done]
            keep = ~done
            row, tokens, ranks, at, least = row[keep], tokens[keep], ranks[keep], at[keep], least[keep]
            if not len(row):
                break
        here = np.arange(len(row))
        tokens[here, at] = least
        # compaction: everything right of the merged pair moves left by one
        width = tokens.shape[1] - 1
        step = np.arange(width)
        tokens = np.where(step <= at[:, None], tokens[:, :-1], tokens[:, 1:])
        if width == 1:
            out[row, :1] = tokens
            break
        step = np.arange(width - 1)
        ranks = np.where(step < at[:, None], ranks[:, :-1], ranks[:, 1:])
        inner = at < width - 1
        ranks[here[inner], at[inner]] = vocabulary.rank(tokens[here[inner], at[inner]], tokens[here[inner], at[inner] + 1])
        inner = at > 0
        ranks[here[inner], at[inner] - 1] = vocabulary.rank(tokens[here[inner], at[inner] - 1], tokens[here[inner], at[inner]])
    return out


def merge_long(piece: bytes, vocabulary: Vocabulary) -> list[int]:
    """The same merges for one long piece, from a heap of pairs."""
    ids, byte = vocabulary.table("ids"), vocabulary.table("byte")
    n = len(piece)
    start, end, alive = list(range(n)), list(range(1, n + 1)), [True] * n
    before, after = list(range(-1, n - 1)), [*range(1, n), -1]
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := ids.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, stop = heapq.heappop(heap)
        j = after[i] if alive[i] else -1
        if j < 0 or end[j] != stop or start[i] != i:
            continue
        end[i], after[i], alive[j] = stop, after[j], False
        if after[i] >= 0:
            before[after[i]] = i
            if (r := ids.get(piece[i : end[after[i]]])) is not None:
                heapq.heappush(heap, (r, i, end[after[i]]))
        if (k := before[i]) >= 0 and (r := ids.get(piece[k:stop])) is not None:
            heapq.heappush(heap, (r, k, stop))
    return [ids[piece[i : end[i]]] if end[i] - i > 1 else int(byte[piece[i]]) for i in range(n) if alive[i]]


def encode_pieces(pieces: list[bytes], vocabulary: Vocabulary) -> list[np.ndarray]:
    """Ids of each piece."""
    out: list[np.ndarray] = [np.zeros(0, np.int32)] * len(pieces)
    lengths = np.fromiter(map(len, pieces), np.int64, len(pieces))
    byte = vocabulary.table("byte")
    for i in np.flatnonzero(lengths > LONGEST):
        out[i] = np.array(merge_long(pieces[i], vocabulary), np.int32)
    order = np.flatnonzero((lengths > 0) & (lengths <= LONGEST))
    order = order[np.argsort(lengths[order], kind="stable")]
    at = 0
    while at < len(order):
        shortest = int(lengths[order[at]])
        widest = shortest + shortest // 4  # a bucket of lengths that pads little
        stop = min(at + max(1, MATRIX_CELLS // widest), int(np.searchsorted(lengths[order], widest, "right")))
        own = order[at:stop]
        width = int(lengths[own].max())
        matrix = np.full((len(own), width), PAD, np.int32)
        flat = byte[np.frombuffer(b"".join([pieces[i] for i in own]), np.uint8)]
        matrix[np.arange(width) < lengths[own][:, None]] = flat
        merged = merge_rows(matrix, vocabulary)
        sizes = (merged != PAD).sum(1)
        for i, ids in zip(own, np.split(merged[merged != PAD], np.cumsum(sizes)[:-1]), strict=True):
            out[i] = ids
        at = stop
    return out


class Encoder:
    """Encodes batches; remembers pieces from batch to batch up to a bound."""

    def __init__(self, vocabulary: Vocabulary):
        self.vocabulary = vocabulary
        self._forget()

    def _forget(self) -> None:
        self.known: dict[str, int] = {}
        self.ids = np.zeros(0, np.int32)
        self.starts = np.zeros(0, np.int64)
        self.lengths = np.zeros(0, np.int64)

    def _learn(self, pieces: list[str]) -> None:
        found = encode_pieces([p.encode() for p in pieces], self.vocabulary)
        lengths = np.fromiter(map(len, found), np.int64, len(found))
        self.starts = np.concatenate((self.starts, len(self.ids) + np.cumsum(lengths) - lengths))
        self.lengths = np.concatenate((self.lengths, lengths))
        self.ids = np.concatenate((self.ids, *found))
        self.known |= {p: len(self.known) + i for i, p in enumerate(pieces)}

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after another, and their number in each text."""
        split = self.vocabulary.table("split")
        cut = [split(t) for t in texts]
        pieces = [p for own in cut for p in own]
        if len(self.known) > MOST_PIECES:
            self._forget()
        if new := [p for p in dict.fromkeys(pieces) if p not in self.known]:
            self._learn(new)
        which = np.fromiter(map(self.known.__getitem__, pieces), np.int64, len(pieces))
        lengths = self.lengths[which] if len(which) else np.zeros(0, np.int64)
        ids = self.ids[ragged(self.starts[which], lengths)] if len(which) else np.zeros(0, np.int32)
        ends = np.concatenate(([0], np.cumsum(lengths)))[np.cumsum([0, *map(len, cut)])]
        return ids, np.diff(ends)


def _joined(ids: np.ndarray, counts: np.ndarray, data: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What each id stands for, all one after another, and where each text's part begins and ends."""
    own = lengths[ids]
    ends = np.concatenate(([0], np.cumsum(own)))[np.concatenate(([0], np.cumsum(counts)))]
    return data[ragged(starts[ids], own)], ends


def decode(ids: np.ndarray, counts: np.ndarray, vocabulary: Vocabulary) -> list[bytes]:
    """Bytes of each text from its ids."""
    data, ends = _joined(ids, counts, vocabulary.table("bytes"), vocabulary.table("byte_start"), vocabulary.table("byte_len"))
    raw = data.tobytes()
    return [raw[a:b] for a, b in zip(ends, ends[1:], strict=False)]


def decimals(ids: np.ndarray, counts: np.ndarray, vocabulary: Vocabulary) -> list[bytes]:
    """Decimal ids of each text joined by one space."""
    data, ends = _joined(ids, counts, vocabulary.table("digits"), vocabulary.table("digit_start"), vocabulary.table("digit_len"))
    raw = data.tobytes()
    return [raw[a : max(a, b - 1)] for a, b in zip(ends, ends[1:], strict=False)]


def encode_documents(docs: DataFrame, vocabulary: Vocabulary) -> DataFrame:
    """doc_id and ids of every row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(shared.value)
        for batch in blocks(batches, "text", 250_000):
            ids, counts = encoder.encode(as_text(column(batch, "text")))
            offsets = pa.array(np.concatenate(([0], np.cumsum(counts))).astype(np.int32))
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), pa.ListArray.from_arrays(offsets, pa.array(ids))], ["doc_id", "ids"])

    rows = docs.select("doc_id", "text")
    return map_arrow(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def encode_digest(docs: DataFrame, vocabulary: Vocabulary) -> DataFrame:
    """doc_id, n_tokens and the SHA-256 of the ids and of the decoded bytes of every row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)
    sha = lambda raw: hashlib.sha256(raw).hexdigest()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(shared.value)
        for batch in blocks(batches, "text", 250_000):
            ids, counts = encoder.encode(as_text(column(batch, "text")))
            written, decoded = decimals(ids, counts, shared.value), decode(ids, counts, shared.value)
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), pa.array(counts.astype(np.int64)), pa.array(map(sha, written), pa.string()), pa.array(map(sha, decoded), pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    rows = docs.select("doc_id", "text")
    return map_arrow(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string")
