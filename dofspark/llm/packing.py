"""Best-fit-decreasing packing of tokenized documents into sequences."""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ranked, released, split_words, stored

CAPACITY, END, CACHED, LONGEST_CACHED, TOGETHER = 4096, 1, 500_000, 40, 2000
MARKS = b".,;:!?|&%*$#"


class WordIds(dict):
    """Word (bytes without ASCII white space) -> its ids as little-endian bytes; holds some CACHED words.

    The vocabulary drops white space and never merges across it, so a text's ids are its words' ids in a row. New
    words are encoded many at a time."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # Spark's tasks are the threads
        from tokenizers import Tokenizer

        super().__init__()
        self.model = Tokenizer.from_file(path)
        vocabulary = self.model.get_vocab(with_added_tokens=False)
        self.closes = np.zeros(max(vocabulary.values(), default=0) + 1_000, bool)
        self.closes[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True

    def alone(self, word: bytes) -> bytes:
        return np.asarray(self.model.encode(word.decode(), add_special_tokens=False).ids, "<u4").tobytes()

    def learn(self, words: list[bytes]) -> dict[bytes, bytes]:
        """Ids of words that are not known yet. Marks behind a letter are a word of their own to the vocabulary. A word of
        letters is one token run that a word-ending token closes, so many are encoded as one text and cut there."""
        if len(self) > CACHED:  # what is frequent comes back with the next texts
            self.clear()
        split = {w: core for w in words if (core := w.rstrip(MARKS)) != w and core[-1:].isalpha()}
        new = {c for c in split.values() if c not in self}
        new.update(w[len(c) :] for w, c in split.items() if w[len(c) :] not in self)
        new.update(w for w in words if w not in split)
        letters = [w for w in new if len(w) <= LONGEST_CACHED and w.decode().isalpha()]
        parts = [letters[at : at + 128] for at in range(0, len(letters), 128)]
        made: dict[bytes, bytes] = {}
        for part, found in zip(parts, self.model.encode_batch_fast([b" ".join(p).decode() for p in parts], add_special_tokens=False), strict=True):
            ids = np.asarray(found.ids, "<u4")
            raw, ends = ids.tobytes(), (4 * np.flatnonzero(self.closes[ids]) + 4).tolist()
            if len(ends) == len(part):
                made.update(zip(part, (raw[a:b] for a, b in zip([0, *ends], ends, strict=False)), strict=True))
        self.update(made)
        for w in new:
            if w not in made:
                made[w] = self.alone(w)
                if len(w) <= LONGEST_CACHED:
                    self[w] = made[w]
        for w, core in split.items():
            made[w] = (self.get(core) or made[core]) + (self.get(tail := w[len(core) :]) or made[tail])
            if len(w) <= LONGEST_CACHED:
                self[w] = made[w]
        return made

    def ids(self, texts: list[str | None]) -> Iterator[bytes]:
        """The texts' ids: the different words are looked up once for all texts, then gathered by number."""
        words, number, sizes = split_words([(t or "").encode() for t in texts], lower=False)
        own = list(map(self.get, words))
        gaps = [i for i, v in enumerate(own) if v is None]
        made = self.learn([words[i] for i in gaps]) if gaps else {}
        for i in gaps:
            own[i] = made[words[i]]
        size = np.fromiter(map(len, own), np.int64, len(own)) // 4
        pool, start = np.frombuffer(b"".join(own), "<u4"), np.cumsum(size) - size
        each = size[number]
        ends = np.cumsum(each)
        ids = pool[np.repeat(start[number] - (ends - each), each) + np.arange(ends[-1] if len(ends) else 0)].tobytes()
        last = np.concatenate([[0], ends])[np.cumsum(sizes)].tolist()
        for a, b in zip([0, *last], last, strict=False):
            yield ids[4 * a : 4 * b]


_loaded: dict[str, WordIds] = {}


def word_ids(path: str) -> WordIds:
    """One for each Python worker, as workers are used again."""
    if path not in _loaded:
        _loaded[path] = WordIds(path)
    return _loaded[path]


def pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of each piece of each row of docs(doc_id, text)."""
    end = np.asarray([END], "<u4").tobytes()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = word_ids(vocabulary)
        for batch in batches:
            out, docs, texts = [], batch["doc_id"].to_pylist(), batch["text"].to_pylist()
            for doc, raw in ((d, r + end) for at in range(0, len(docs), TOGETHER) for d, r in zip(docs[at : at + TOGETHER], words.ids(texts[at : at + TOGETHER]), strict=True)):
                out += [(doc, k, k * capacity, len(part) // 4, zlib.crc32(part)) for k in range(-(-len(raw) // (4 * capacity))) for part in (raw[k * 4 * capacity : (k + 1) * 4 * capacity],)]
            columns = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(released(cut), "doc_id long, piece int, start long, length long, ids_crc32 long")


class Openings:
    """Segment tree over remaining capacities: how many stacks of open bins there are at each; finds the tightest fit."""

    def __init__(self, capacity: int):
        self.n = 1 << capacity.bit_length()
        self.tree = [0] * (2 * self.n)

    def add(self, at: int, by: int) -> None:
        at += self.n
        while at:
            self.tree[at] += by
            at >>= 1

    def tightest(self, least: int) -> int:
        """The smallest capacity of at least `least` with an open bin, or -1."""
        at = least + self.n
        if self.tree[at]:
            return least
        while at > 1:
            if not at & 1 and self.tree[at + 1]:
                at += 1
                while at < self.n:
                    at = 2 * at if self.tree[2 * at] else 2 * at + 1
                return at - self.n
            at >>= 1
        return -1


def best_fit(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int, int]]:
    """Best-fit decreasing over counts of pieces by length, as runs (length, first rank, pieces, first bin, per bin, offset).

    Pieces of one length are interchangeable and so are bins with equal room, so whole stacks of bins are filled at
    once; the packing is the one that placing piece by piece gives, and the work depends on the capacity alone."""
    open_bins: dict[int, list[tuple[int, int]]] = {}  # remaining capacity -> stacks (first bin, bins)
    tree, bins, runs = Openings(capacity), 0, []

    def put(room: int, first: int, n: int) -> None:
        if n and room:
            open_bins.setdefault(room, []).append((first, n))
            tree.add(room, 1)

    for length in sorted(counts, reverse=True):
        left, rank = counts[length], 0
        while left:
            room = tree.tightest(length)
            if room < 0:
                room, per = capacity, capacity // length
                first, n = bins, -(-left // per)
                bins += n
            else:
                first, n = open_bins[room].pop()
                tree.add(room, -1)
                per = room // length
            take = min(left, n * per)
            runs.append((length, rank, take, first, per, capacity - room))
            full, rest = divmod(take, per)
            put(room - per * length, first, full)
            if rest:
                put(room - rest * length, first + full, 1)
            put(room, first + full + (rest > 0), n - full - (rest > 0))
            left, rank = left - take, rank + take
    return runs


def packed(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for each piece of docs(doc_id, text).

    The driver gets one count for each length (at most `capacity` rows) and sends back the runs of best_fit; a piece's
    rank among those of its length gives its bin and place. Null and empty texts are the end id alone; repeated rows
    and repeated doc_ids are packed as documents of their own."""
    cut = stored(pieces(docs, vocabulary, capacity), "pack-pieces")
    counts = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}
    runs = np.asarray(sorted(best_fit(counts, capacity)), dtype=np.int64).reshape(-1, 6)
    sent = docs.sparkSession.sparkContext.broadcast(runs)
    rows = ranked(cut, ["length"], [F.col("doc_id"), F.col("piece"), F.col("ids_crc32")], "pack-order").drop("group_rows")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = sent.value
        step = int(table[:, 1].max()) + 1 if len(table) else 1
        key = table[:, 0] * step + table[:, 1]
        for batch in batches:
            length, rank = batch["length"].to_numpy(), batch["rank"].to_numpy()
            run = table[np.searchsorted(key, length * step + np.minimum(rank, step - 1), side="right") - 1]
            nth = rank - run[:, 1]
            places = [pa.array(run[:, 3] + nth // run[:, 4]), pa.array(run[:, 5] + nth % run[:, 4] * length)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *places], [*batch.schema.names[:-1], "sequence_id", "offset"])

    return rows.mapInArrow(released(place), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
