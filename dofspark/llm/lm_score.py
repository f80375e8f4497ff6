"""LM scoring by online logistic context mixing over the bits of all words: of their codes, or as they are spelled."""

from __future__ import annotations

import bisect
import heapq
import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import crc_mod, discard, released, split_words, stored

FOLDS, HELD = 7, 2
#: Words that have a code of their own in their class (the most frequent ones that occur LEAST times; others have one for all,
#: then bits of their hash), and those of them that count as common; classes of words.
WORDS, LEAST, COMMON, CLASSES = 1 << 14, 3, 256, 64
#: Bits of the slot numbers of each predictor's table. The contexts of the bits of a word's code are none, the last common
#: word, the last word, the last two words; those of a spelled byte's bits are one to four bytes and all the word's before it.
WORD_BITS, BYTE_BITS = (19, 19, 22, 22), (16, 18, 20, 20, 20)
#: Bits of a word's hash, and those of them that its code may have, at most. Where the nodes of codes within classes, and of
#: hashes, begin in the table without context.
HASH, DEEP, WITHIN, HASHED = 31, 10, 1 << 10, 1 << 15
#: Bits that are mixed, then learnt, at a time; text bytes, at six to a word, whose words are looked at together; text bytes of a
#: block, for which a task holds a dictionary; text bytes, and words, that one learning task sees, about.
CHUNK, PIECE, BLOCK_BYTES, LEARN_BYTES, LEARN_WORDS = 1 << 14, 1 << 20, 24 << 20, 48 << 20, 1 << 20
SLICE, BUCKETS, RATE, DELTA = 1 << 16, 33, 0.05, 0.3
#: Words beside those known by heart whose class a worker keeps.
MOST_NUMBERS = 300_000

_LOG = np.log(np.arange(65536) + DELTA).astype(np.float32)
# Counts are sent as one byte: exact up to 64, then in steps of an eighth of an octave.
_LIFT = np.concatenate([np.arange(65), 64 * 2.0 ** (np.arange(1, 192) / 8)])
_PAIR = np.arange(65536)
_STRETCH = np.log((_LIFT[_PAIR >> 8] + DELTA) / (_LIFT[_PAIR & 255] + DELTA)).astype(np.float32)
#: How sure a predictor is, by how often it has seen a context: 0, 1 and 2, up to 15, more.
_SURE = np.searchsorted([1, 3, 16], np.arange(4096), side="right").astype(np.uint8)
_SURE_PAIR = _SURE[np.minimum(_LIFT[_PAIR >> 8] + _LIFT[_PAIR & 255], 4095).astype(np.int64)]


#: Where the bits of a byte lie beside the slot of a context: those of either half together.
_BESIDE = np.asarray([n if n < 16 else 16 * ((n >> (d := n.bit_length() - 5) & 15) + 1) + (1 << d | n & (1 << d) - 1) for n in range(256)])


def packed_counts(n: np.ndarray) -> np.ndarray:
    return np.where(n <= 64, n, np.minimum(255, 64 + np.round(8 * np.log2(np.maximum(n, 64) / 64)))).astype(np.uint8)


class Mixer:
    """Bit predictors that count both bits in the slots of their hashed contexts; a logistic mix of their stretched chances,
    with weights that a gate selects; and a map that refines the mixed chance. Everything learns online: a chunk of bits is
    predicted, then the counts, the weights and the map move by it."""

    GATES = 64  # how sure the last three predictors are

    def __init__(self, bits: tuple[int, ...], contexts: int):
        self.bits, self.contexts = bits, contexts
        n = len(bits)
        self.counts = [np.zeros(2 << b, np.uint16) for b in bits]
        self.weights = np.full((n + 1, self.GATES), 1.5 / n, np.float32)
        self.weights[n] = 0
        self.moved = np.full_like(self.weights, 1e-2)
        chance = 1 / (1 + np.exp(-(np.arange(BUCKETS) - BUCKETS // 2) / 2.0))
        self.map = np.tile(np.stack([1 - chance, chance]) * 20, (contexts, 1, 1)).transpose(1, 0, 2).copy()  # [2, contexts, BUCKETS]
        self.seen, self.frozen = 0, False

    def inputs(self, slots: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """(stretched chances of a 1, one row for each predictor and a constant one; gates)"""
        x = np.empty((len(slots) + 1, len(slots[0])), np.float32)
        gate = np.zeros(len(slots[0]), np.int64)
        for c, at in enumerate(slots):
            if self.frozen:
                pair = self.counts[c].take(at, mode="clip")
                _STRETCH.take(pair, out=x[c], mode="clip")
                sure = _SURE_PAIR.take(pair, mode="clip") if c >= len(slots) - 3 else None
            else:
                pair = self.counts[c].view(np.uint32).take(at, mode="clip")
                if (pair & 0x80008000).any():  # both counts are halved before one can run over
                    full = np.unique(at[pair & 0x80008000 > 0])
                    self.counts[c].reshape(-1, 2)[full] //= 2
                    pair = self.counts[c].view(np.uint32)[at]
                n0, n1 = (pair & 0xFFFF).astype(np.int64), (pair >> 16).astype(np.int64)
                np.subtract(_LOG.take(n1, mode="clip"), _LOG.take(n0, mode="clip"), out=x[c])
                sure = _SURE.take(n0 + n1, mode="clip") if c >= len(slots) - 3 else None
            if sure is not None:
                gate <<= 2
                gate += sure
        x[-1] = 0.3
        return x, gate

    def mixed(self, x: np.ndarray, gate: np.ndarray) -> np.ndarray:
        mix = self.weights[0].take(gate, mode="clip")
        mix *= x[0]
        for c in range(1, len(x)):
            own = self.weights[c].take(gate, mode="clip")
            own *= x[c]
            mix += own
        return np.clip(mix, -8, 8, out=mix)

    def refined(self, mix: np.ndarray, context: np.ndarray) -> np.ndarray:
        """The mean of the mixed chance and what came of such chances in this context, read between two buckets."""
        at = mix * 2
        at += BUCKETS // 2
        low = np.minimum(at.astype(np.int64), BUCKETS - 2)
        at -= low
        low += context * BUCKETS
        table = (self.map[1] / (self.map[0] + self.map[1])).astype(np.float32).ravel()
        steps = np.diff(table, append=table[-1:])
        p = 1 / (1 + np.exp(-mix))
        at *= steps.take(low, mode="clip")
        at += table.take(low, mode="clip")
        p += at
        p *= 0.5
        return np.clip(p, 2.0**-20, 1 - 2.0**-20, out=p)

    def score(self, slots: list[np.ndarray], context: np.ndarray, bit: np.ndarray) -> np.ndarray:
        """Natural logarithm of the chance of each bit."""
        p = self.refined(self.mixed(*self.inputs(slots)), context)
        return np.log(np.abs((1 - bit).astype(np.float32) - p))

    def learn(self, slots: list[np.ndarray], context: np.ndarray, bit: np.ndarray) -> None:
        """Predicts a chunk of bits, then moves by what came."""
        x, gate = self.inputs(slots)
        mix = self.mixed(x, gate)
        x *= bit.astype(np.float32) - 1 / (1 + np.exp(-mix))
        order = np.argsort(gate.astype(np.uint8), kind="stable")
        size = np.bincount(gate, minlength=self.GATES)
        gates = np.flatnonzero(size)
        first = (np.cumsum(size) - size)[gates]
        pull = np.add.reduceat(x.take(order, axis=1), first, axis=1)
        self.moved[:, gates] += pull * pull
        self.weights[:, gates] += RATE * pull / np.sqrt(self.moved[:, gates])
        low = (mix * 2 + (BUCKETS // 2 + 0.5)).astype(np.int64) + context * BUCKETS
        size = self.contexts * BUCKETS
        self.map += np.bincount(low + bit * size, minlength=2 * size).reshape(self.map.shape)
        for c, at in enumerate(slots):
            np.add.at(self.counts[c], 2 * at + bit, np.uint16(1))
        self.seen += len(bit)

    # A learning task's model goes out in slices of its counts, and one row (at -1) of what the weights and maps add up to.

    def slices(self) -> Iterator[tuple[int, bytes]]:
        if not self.seen:
            return
        at = 0
        for counts in self.counts:
            for k in range(0, len(counts), SLICE):
                own = counts[k : k + SLICE]
                if own.any():
                    yield at, pack(planes(own))
                at += 1
        more = np.concatenate([[self.seen], (self.weights * np.float64(self.seen)).ravel(), self.map.ravel()])
        yield -1, pack(more.tobytes())

    def frozen_from(self, parts: DataFrame) -> Mixer:
        """The model of all learning tasks: counts and maps are added up, weights are averaged by the bits each has seen."""
        kind = "at long, raw binary"
        halves = parts.repartition("at", F.pmod(F.xxhash64("raw"), F.lit(8))).mapInArrow(released(add_up), kind)
        flat = [np.zeros(len(c), np.uint8) for c in self.counts]
        first = np.cumsum([0, *(-(-len(c) // SLICE) for c in self.counts)])
        for row in halves.repartition("at").mapInArrow(released(add_up), kind).toLocalIterator():
            if row["at"] < 0:
                more = np.frombuffer(unpack(row["raw"]))
                n = self.weights.size
                self.seen = int(more[0])
                self.weights = (more[1 : n + 1] / max(more[0], 1)).astype(np.float32).reshape(self.weights.shape)
                self.map = more[n + 1 :].reshape(self.map.shape)
            else:
                c = int(np.searchsorted(first, row["at"], side="right")) - 1
                at = (row["at"] - first[c]) * SLICE
                own = packed_counts(thick(row["raw"]))
                flat[c][at : at + len(own)] = own
        self.counts, self.frozen, self.moved = [c.view(np.uint16) for c in flat], True, None
        return self

    def __getstate__(self) -> dict:
        return self.__dict__ | {"counts": [pack(c.tobytes()) for c in self.counts]}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self.counts = [np.frombuffer(unpack(c), np.uint16) for c in state["counts"]]


def thick(raw: bytes) -> np.ndarray:
    return np.frombuffer(unpack(raw), np.uint8).reshape(4, -1).T.copy().view("<u4").ravel()


def planes(numbers: np.ndarray) -> bytes:
    return numbers.astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes()


def pack(raw: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1, write_content_size=True).compress(raw)


def unpack(z: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(z)


def add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    got: dict[int, np.ndarray] = {}
    for batch in batches:
        for at, raw in zip(batch["at"].to_pylist(), batch["raw"].to_pylist(), strict=True):
            new = thick(raw) if at >= 0 else np.frombuffer(unpack(raw))
            got[at] = got[at] + new if at in got else new
    made = [pack(planes(v) if at >= 0 else v.tobytes()) for at, v in got.items()]
    yield pa.RecordBatch.from_arrays([pa.array(got, pa.int64()), pa.array(made, pa.binary())], ["at", "raw"])


def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches of words, several at a time."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) >= 1 << 14 or sum(b.nbytes for b in held) >= PIECE:
            yield pa.concat_batches(held)
            held = []
    if held:
        yield pa.concat_batches(held)


def hashed(context: np.ndarray, bits: int) -> np.ndarray:
    """Slots of contexts (32 bits). The nodes of a code lie beside them, at the slot xor a small number: those that come often
    are in one line of memory, and what two contexts share is as it is by chance."""
    h = context * np.uint32(0x85EBCA6B)
    h ^= h >> np.uint32(15)
    h *= np.uint32(0xC2B2AE35)
    return (h >> np.uint32(32 - bits)).astype(np.int64)


class Classes:
    """Every word has a class, by where it stands among all words read from their ends; classes are ranges of about equal
    weight, and a heavy word is one by itself. A class has a code word of bits, and so has the end of a text."""

    def __init__(self, words: list[bytes], counts: list[int]):
        """words: the frequent ones, the most frequent first. They alone make the ranges."""
        self.ids = {w: k for k, w in enumerate(words)}
        least = sum(counts) / CLASSES
        cuts, held = [b""], 0.0
        for back, c in sorted((w[::-1], c) for w, c in zip(words, counts, strict=True)):
            if c >= least or held + c > least:
                held = 0.0
                if cuts[-1] != back:
                    cuts.append(back)
            held += c
            if c >= least:
                cuts.append(back + b"\0")
                held = 0.0
        self.cuts, self.n = cuts, len(cuts)
        self.end, self.start = len(words) + self.n, len(words) + self.n + 1  # as context: words by heart, classes, end, start
        self.own = np.asarray([*map(self.of, words), *range(self.n), self.n], np.int64)
        self.numbers: Numbers | None = None

    def of(self, word: bytes) -> int:
        return bisect.bisect_right(self.cuts, word[::-1]) - 1

    def coded(self, weight: np.ndarray, counts: np.ndarray | None = None, rest: np.ndarray | None = None, different: np.ndarray | None = None) -> Classes:
        """With code words that are the shorter, the heavier what they stand for is. First comes the class's; the last weight
        is of the end. Then, by the counts of the words by heart, and of the rest of each class, comes the word's own in its
        class, or that of the class's rest. Of the rest, bits of the hash follow: as many as tell `different` words apart."""
        codes = code_words(weight)
        nothing: list[tuple[int, int]] = []
        self.depth, self.within = np.zeros(len(weight), np.int64), len(codes)
        inner, self.base = [nothing] * (len(self.ids) + len(weight)), np.zeros(len(weight), np.int64)
        nodes = WITHIN
        if counts is not None:
            words = np.asarray(self.own[: len(self.ids)])
            for c in range(self.n):
                of = [*np.flatnonzero(words == c).tolist(), *([len(self.ids) + c] if rest[c] else [])]
                for k, path in zip(of, code_words(np.asarray([counts[k] if k < len(self.ids) else rest[c] for k in of])), strict=True):
                    inner[k] = path
                self.base[c], nodes = nodes, nodes + len(of)
            self.depth[: self.n] = np.clip(np.round(np.log2(np.maximum(different, 1))), 0, DEEP)
        codes += inner
        self.deep = len(codes) + 2 ** np.arange(DEEP + 1) - 1  # where the codes of hashes of so many bits begin
        codes += [[(1 << d | h >> b - d, h >> b - 1 - d & 1) for d in range(b)] for b in range(DEEP + 1) for h in range(1 << b)]
        self.length = np.asarray([len(p) for p in codes], np.int64)
        self.first = np.cumsum(self.length) - self.length
        kind = lambda k: (0, 31) if k < self.within else (32, 15) if k < self.deep[0] else (48, DEEP)
        self.steps = np.asarray([n | side << 16 | low + min(d, most) << 17 for k, p in enumerate(codes) for low, most in [kind(k)] for d, (n, side) in enumerate(p)], np.int64)
        return self

    def symbols(self, words: list[bytes]) -> np.ndarray:
        """The number of each word that is known by heart, or that of its class."""
        if self.numbers is None or len(self.numbers) > len(self.ids) + MOST_NUMBERS:
            self.numbers = Numbers(self)
        return np.fromiter(map(self.numbers.__getitem__, words), np.int64, len(words))

    def __getstate__(self) -> dict:
        return self.__dict__ | {"numbers": None}


class Numbers(dict):
    """Word -> its symbol; words that are not known by heart are looked up once while there is room."""

    def __init__(self, classes: Classes):
        super().__init__(classes.ids)
        self.base, self.of = len(classes.ids), classes.of

    def __missing__(self, word: bytes) -> int:
        found = self[word] = self.base + self.of(word)
        return found


def code_words(weight: np.ndarray) -> list[list[tuple[int, int]]]:
    """For each weight, (node, side) from the root on; the heavier, the fewer. The root is 0, heavy nodes come first."""
    heap = [(max(w, 1.0), k) for k, w in enumerate(weight.tolist())]
    heapq.heapify(heap)
    parent, new = {}, len(heap)
    while len(heap) > 1:
        (wa, a), (wb, b) = heapq.heappop(heap), heapq.heappop(heap)
        parent[a], parent[b] = (new, 0), (new, 1)
        heapq.heappush(heap, (wa + wb, new))
        new += 1
    paths = []
    for k in range(len(weight)):
        path = []
        while k in parent:
            k, side = parent[k]
            path.append((new - 1 - k, side))
        paths.append(path[::-1])
    return paths


def whole(symbols: np.ndarray, codes: np.ndarray, heart: int, end: int) -> np.ndarray:
    """A text's symbols; those of words that are not known by heart hold the word's code (its hash, and 1 << HASH if it has a
    training count) and one above them."""
    out = symbols.astype(np.int64)
    out[(symbols >= heart) & (symbols != end)] += codes.astype(np.int64) + 1 << 16
    return out


def contexts_of(ids: np.ndarray) -> np.ndarray:
    """What a word is as a context: its number by heart, or its hash; its class if nothing else is known of it."""
    return np.where(ids >> 16 > 0, (ids >> 16) - 1 | 1 << HASH, ids)


@dataclass
class Piece:
    """Symbols of several texts, or of a part of one: the text of each, and the three contexts before a part. Made from words,
    it may say which symbols they are and which of the different words each is."""

    ids: np.ndarray
    text: np.ndarray
    before: tuple[int, int, int]  # the last common word, the word before the last, the last word
    place: np.ndarray | None = None
    words: list[bytes] | None = None
    which: np.ndarray | None = None


def word_mixer() -> Mixer:
    mixer = Mixer(WORD_BITS, 64)
    mixer.weights[:-1] = 0.2
    mixer.weights[0] = 0.8  # what holds without context leads until the others have shown what they know
    return mixer


def byte_mixer() -> Mixer:
    return Mixer(BYTE_BITS, 256)


def word_events(classes: Classes, piece: Piece) -> Iterator[tuple]:
    """(symbols from, to, owner, slots, context, bit) of the bits of the piece's words, a chunk at a time: of the class, then of
    the word in its class, then of its hash, as far as they are known."""
    full, text, n = piece.ids, piece.text, len(piece.ids)
    ids, own_context = full & 0xFFFF, contexts_of(full)
    place = np.arange(n)
    starts = np.flatnonzero(np.diff(text, prepend=-1))
    start = np.repeat(starts, np.diff(starts, append=n))
    last, last2, common = (np.full(n, classes.start, np.int64) for _ in range(3))
    last[1:], last2[2:] = own_context[:-1], own_context[:-2]
    last[starts] = last2[starts] = classes.start
    second = starts[starts + 1 < n] + 1
    last2[second[text[second] == text[second - 1]]] = classes.start
    at = np.maximum.accumulate(np.where(full < COMMON, place, -1))
    common[1:] = np.where(at[:-1] >= start[1:], ids[np.maximum(at[:-1], 0)], classes.start)
    if piece.before != (classes.start,) * 3:  # a part of a text: what stood before it
        common[common == classes.start], last2[0], last[0] = piece.before
        if n > 1:
            last2[1] = piece.before[2]
    one, two = last.astype(np.uint32), last2.astype(np.uint32)
    contexts = [common.astype(np.uint32) + np.uint32(1) << np.uint32(12), one * np.uint32(0x2C1B3C6D) + np.uint32(5), (one * np.uint32(0x297A2D39) ^ two) * np.uint32(0x1B56C4E9) + np.uint32(7)]
    # up to three codes of each word
    own, code = classes.own[ids], (full >> 16) - 1
    rest = code >> HASH > 0
    inside, deep = rest | (ids < len(classes.ids)), rest & (classes.depth[own] > 0)
    several = 1 + inside + deep
    behind = np.cumsum(several)
    at = behind - several
    of = np.repeat(place, several)
    unit, base, salt = np.zeros(len(of), np.int64), np.zeros(len(of), np.int64), np.zeros(len(of), np.uint32)
    unit[at] = own
    to, c = at[inside] + 1, own[inside]
    unit[to], base[to], salt[to] = classes.within + ids[inside], classes.base[c], c + 1
    to, c = at[deep] + 2, own[deep]
    depth = classes.depth[c]
    unit[to], base[to], salt[to] = classes.deep[depth] + ((code[deep] & (1 << HASH) - 1) >> HASH - depth), HASHED + (c << DEEP), c + 257
    salt *= np.uint32(0x9E3779B1)
    contexts = [hashed(h[of] ^ salt, b) for h, b in zip(contexts, WORD_BITS[1:], strict=True)]
    length, first = classes.length[unit], classes.first[unit]
    upto = np.cumsum(length)
    words = upto[behind - 1]
    low = 0
    while low < n:
        high = max(low + 1, int(np.searchsorted(words, (words[low - 1] if low else 0) + CHUNK, side="right")))
        a, b = int(at[low]), int(behind[high - 1])
        size = length[a:b]
        before = upto[a:b] - size - (upto[a] - length[a])
        step = classes.steps[np.repeat(first[a:b] - before, size) + np.arange(int(size.sum()))]
        node = step & 0xFFFF
        slots = [np.repeat(base[a:b], size) + node, *(np.repeat(h[a:b], size) ^ node for h in contexts)]
        yield low, high, np.repeat(of[a:b] - low, size), slots, step >> 17, step >> 16 & 1
        low = high


def byte_events(words: list[bytes]) -> Iterator[tuple]:
    """(words from, to, owner, slots, context, bit) of the bits of spelled words; a blank ends each."""
    low = 0
    sizes = np.cumsum([len(w) + 1 for w in words])
    while low < len(words):
        high = max(low + 1, int(np.searchsorted(sizes, (sizes[low - 1] if low else 0) + CHUNK // 8, side="right")))
        raw = np.frombuffer(b" ".join(words[low:high]) + b" ", np.uint8)
        size = np.fromiter((len(w) + 1 for w in words[low:high]), np.int64, high - low)
        first = np.cumsum(size) - size
        owner = np.repeat(np.arange(high - low), size)
        at = np.arange(len(raw)) - first[owner]
        wide = raw.astype(np.uint32) + np.uint32(1)
        back = []
        for k in range(1, 5):
            b = np.zeros(len(raw), np.uint32)
            b[k:] = wide[:-k]
            b[at < k] = 0
            back.append(b)
        own = (wide * np.uint32(0x9E3779B1) ^ np.uint32(0x5BD1E995)) * (at.astype(np.uint32) * np.uint32(2) + np.uint32(0x2545F491))
        total = np.cumsum(own, dtype=np.uint32)
        whole = total - own - (total - own)[first][owner]  # of all the bytes so far
        two = back[0] + (back[1] << np.uint32(9))
        three = two + (back[2] << np.uint32(18))
        contexts = [back[0] + (np.minimum(at, 15).astype(np.uint32) << np.uint32(9)), two, three * np.uint32(3), three * np.uint32(0x2C1B3C6D) + back[3], whole * np.uint32(0x297A2D39) + np.uint32(1)]
        shift = np.arange(7, -1, -1)
        byte = raw.astype(np.int64)
        bit = (byte[:, None] >> shift & 1).ravel()
        node = ((1 << np.arange(8)) + (byte[:, None] >> shift + 1 & (1 << np.arange(8)) - 1)).ravel()
        beside = _BESIDE.take(node)
        slots = [np.repeat(hashed(h, b), 8) ^ beside for h, b in zip(contexts, BYTE_BITS, strict=True)]
        yield low, high, np.repeat(owner, 8), slots, node, bit
        low = high


def spelled(mixer: Mixer, words: list[bytes]) -> np.ndarray:
    """log10 of the chance of each word's bytes and the blank that ends it."""
    out = np.zeros(len(words))
    for low, high, owner, slots, context, bit in byte_events(words):
        out[low:high] = np.bincount(owner, mixer.score(slots, context, bit), high - low)
    return out / math.log(10)


def ended(which: np.ndarray, sizes: np.ndarray, end: int, kind: type) -> np.ndarray:
    """The numbers of all texts' words in their order, with one for the end behind each text."""
    flat = np.full(len(which) + len(sizes), end, kind)
    flat[np.arange(len(which)) + np.repeat(np.arange(len(sizes)), sizes)] = which
    return flat


def pieces(classes: Classes, texts: list[str | None]) -> Iterator[Piece]:
    """All texts, each with its end, as pieces."""
    words, which, sizes = split_words([(t or "").encode() for t in texts])
    flat = ended(classes.symbols(words)[which], sizes, classes.end, np.int64)
    return cut(classes, np.split(flat, np.cumsum(sizes + 1)[:-1]))


def cut(classes: Classes, texts: Iterable[np.ndarray]) -> Iterator[Piece]:
    """Texts, as symbols, in pieces of a bounded size; of a long text, a piece for each of its parts."""
    most, nothing = max(1, PIECE // 6), (classes.start,) * 3
    held: list[tuple[int, np.ndarray]] = []
    used = 0

    def made() -> Piece:
        piece = Piece(np.concatenate([ids for _, ids in held]).astype(np.int64), np.repeat([k for k, _ in held], [len(ids) for _, ids in held]), nothing)
        held.clear()
        return piece

    for k, ids in enumerate(texts):
        if held and used + len(ids) > most:
            yield made()
            used = 0
        if len(ids) <= most:
            held.append((k, ids))
            used += len(ids)
            continue
        before = nothing
        for at in range(0, len(ids), most):
            part = ids[at : at + most].astype(np.int64)
            yield Piece(part, np.full(len(part), k), before)
            frequent, own = part[part < COMMON], contexts_of(part[-2:])
            before = (int(frequent[-1]) if len(frequent) else before[0], int(own[-2]) if len(own) > 1 else before[2], int(own[-1]))
    if held:
        yield made()


def scored(classes: Classes, mixer: Mixer, texts: list[np.ndarray]) -> np.ndarray:
    """log10 of the chance of the codes of each text, given as symbols."""
    out = np.zeros(len(texts))
    for piece in cut(classes, texts):
        chance = np.zeros(len(piece.ids))
        for low, high, owner, slots, context, bit in word_events(classes, piece):
            chance[low:high] = np.bincount(owner, mixer.score(slots, context, bit), high - low)
        out += np.bincount(piece.text, chance, len(texts))
    return out / math.log(10)


@dataclass
class Shares:
    """How a class's chance is shared among its words. A word that occurs c < LEAST times weighs c + 1 times the words that
    occur once more, shared by those that occur c times, as is usual for rare events; others weigh what they count. Words that
    no training text has weigh, together, as much as those that occur once, and share that by how they are spelled."""

    weight: np.ndarray  # of a word by its count, below LEAST
    total: np.ndarray  # of all words of each class
    unseen: np.ndarray
    spelled: np.ndarray  # share of each class in what the speller makes, by the words that occur once

    @staticmethod
    def of(counts: np.ndarray, often: np.ndarray) -> Shares:
        """counts: training tokens of each class; often: [class, c] its words that occur c <= LEAST times."""
        every = often.sum(0)
        weight = np.arange(LEAST, dtype=np.float64)
        for c in range(1, LEAST):
            if every[c] and every[c + 1]:
                weight[c] = min(c, (c + 1) * every[c + 1] / every[c])
        unseen = np.maximum(often[:, 1], 0.5)
        total = counts + unseen + sum(often[:, c] * (weight[c] - c) for c in range(1, LEAST))
        return Shares(weight, total, unseen, (often[:, 1] + 0.5) / (often[:, 1] + 0.5).sum())

    def chance(self, of: np.ndarray, count: np.ndarray, spelling: np.ndarray | float) -> np.ndarray:
        """log10 of the chances of words of classes `of`; spelling is log10 of what the speller gives."""
        own = np.where(count < LEAST, self.weight[np.minimum(count, LEAST - 1)], count)
        new = self.unseen[of] * np.minimum(10.0**spelling / self.spelled[of], 1.0)
        return np.log10(np.where(count > 0, own, new) / self.total[of] + 1e-300)

    def beside(self, of: np.ndarray, count: np.ndarray, spelling: np.ndarray, together: np.ndarray) -> np.ndarray:
        """log10 of what the bits of a word's codes leave open: whether it is known in its class, and its share of what the
        words with its codes weigh `together` (0: it has them by itself); of a new word, how it is spelled."""
        own = np.where(count < LEAST, self.weight[np.minimum(count, LEAST - 1)], count)
        share = np.where(together > 0, own / np.maximum(together, 1e-9), 1.0) * (1 - self.unseen[of] / self.total[of])
        new = self.unseen[of] / self.total[of] * np.minimum(10.0**spelling / self.spelled[of], 1.0)
        return np.log10(np.where(count > 0, np.minimum(share, 1.0), new) + 1e-300)


def numbered(batches: Iterator[tuple[list, list[str | None]]], folds: int, held: int, block: int) -> Iterator[tuple]:
    """Splits texts, once and for all. (block, doc_ids, bytes of each text's tokens, numbers of the tokens: 0 ends a text) of
    each batch, and (block, words, counts in training texts) behind the batches of a block: words are numbered from 1, then
    come b"", which counts the training texts, and b" ", their bytes."""
    number: dict[bytes, int] = {}
    count, more, used = np.zeros(1, np.int64), np.zeros(2, np.int64), 0

    for docs, texts in batches:
        raw = [(t or "").encode() for t in texts]
        trained = np.asarray([d is None or crc_mod(d, folds) != held for d in docs], bool)
        words, which, sizes = split_words(raw)
        own = np.fromiter((number.setdefault(w, len(number) + 1) for w in words), np.int64, len(words))
        text = np.repeat(np.arange(len(docs)), sizes)
        size = np.bincount(text, np.fromiter(map(len, words), np.int64, len(words))[which] + 1, len(docs)) + 1
        yield block, docs, size.astype(np.int64), ended(own[which], sizes, 0, np.uint32)
        count = np.append(count, np.zeros(len(number) + 1 - len(count), np.int64))
        count[own] += np.bincount(which[trained[text]], minlength=len(words))
        lengths = np.asarray([*map(len, raw)], np.int64)
        more += [trained.sum(), lengths[trained].sum()]
        used += int(lengths.sum())
        if used >= BLOCK_BYTES:
            yield block, [*number, b"", b" "], np.append(count[1:], more)
            number, count, more, used, block = {}, np.zeros(1, np.int64), np.zeros(2, np.int64), 0, block + 1
    yield block, [*number, b"", b" "], np.append(count[1:], more)


def tagged(rows: DataFrame, folds: int, held: int) -> DataFrame:
    """What numbered() makes of the texts of each task: rows of texts (n is null), a batch in each, and rows of words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        some = ((b["doc_id"].to_pylist(), b["text"].to_pylist()) for b in batches if b.num_rows)
        for block, *made in numbered(some, folds, held, TaskContext.get().partitionId() << 24):
            if len(made) == 3:
                docs, size, ids = made
                columns = [[block], [docs], [size.tolist()], [pack(planes(ids))], [None], [None], [None]]
            else:
                words, n = made
                none = [pa.nulls(len(words), k) for k in kinds[1:4]]
                columns = [np.full(len(words), block), *none, words, np.arange(1, len(words) + 1, dtype=np.int32), n]
            yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names)

    names = ["block", "docs", "bytes", "ids", "word", "k", "n"]
    kinds = [pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary(), pa.binary(), pa.int32(), pa.int64()]
    return rows.mapInArrow(released(run), "block long, docs array<bigint>, bytes array<bigint>, ids binary, word binary, k int, n long")


def placed(own: dict[str, list], k: np.ndarray, symbol: np.ndarray, c: np.ndarray, chance: np.ndarray, end: tuple[int, int], per: float, hashes: np.ndarray | None = None, heart: int = 0) -> tuple[list, ...]:
    """(doc_ids, tokens, known tokens, base, log10 of the chance of words beside their codes, bytes, symbols) of the texts of
    a block, from what is known of its words: symbol, training count, log10 of the chance. end: symbol and count of the end.
    With the words' hashes, and how many words are known by heart, also the codes of the other words of each text."""
    symbols, counts, within = np.full(len(k) + 1, end[0], "<u2"), np.full(len(k) + 1, end[1], np.int64), np.zeros(len(k) + 1)
    symbols[k], counts[k], within[k] = symbol, c, chance
    known, base = (counts > 0).astype(np.int64), np.log10(counts + 1) - per
    out: tuple[list, ...] = ([], [], [], [], [], [], [])
    more: list[bytes] = []
    if hashes is not None:
        codes, apart = np.zeros(len(k) + 1, "<u4"), (symbols >= heart) & (symbols != end[0])
        codes[k] = hashes
        codes |= known.astype("<u4") << np.uint32(HASH)
    for docs, size, z in zip(own["docs"], own["bytes"], own["ids"], strict=True):
        ids = thick(z)
        behind = np.flatnonzero(ids == 0) + 1
        first = np.append(0, behind[:-1])
        raw = symbols[ids].tobytes()
        sums = [np.add.reduceat(v[ids], first).tolist() for v in (known, base, within)]
        texts = [raw[2 * a : 2 * b] for a, b in zip(first.tolist(), behind.tolist(), strict=True)]
        for to, values in zip(out, (docs, (behind - first).tolist(), *sums, size, texts), strict=True):
            to.extend(values)
        if hashes is not None:
            far = apart[ids]
            raw, upto = codes[ids[far]].tobytes(), np.concatenate([[0], np.cumsum(far)])
            more += [raw[4 * a : 4 * b] for a, b in zip(upto[first].tolist(), upto[behind].tolist(), strict=True)]
    return out if hashes is None else (*out, more)


def texts_of(batch: pa.RecordBatch, classes: Classes) -> list[np.ndarray]:
    pairs = zip(batch["symbols"].to_pylist(), batch["codes"].to_pylist(), strict=True)
    return [whole(np.frombuffer(s, "<u2"), np.frombuffer(c, "<u4"), len(classes.ids), classes.end) for s, c in pairs]


def learnt_words(texts: DataFrame, classes, folds: int, held: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mixer = word_mixer()
        for batch in batches:
            own = [t for d, t in zip(batch["doc_id"].to_pylist(), texts_of(batch, classes.value), strict=True) if d is None or crc_mod(d, folds) != held]
            for piece in cut(classes.value, own):
                for *_, slots, context, bit in word_events(classes.value, piece):
                    mixer.learn(slots, context, bit)
        yield from slice_rows(mixer)

    return texts.select("doc_id", "symbols", "codes").mapInArrow(released(run), "at long, raw binary")


def class_counts(totals: DataFrame, classes, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(training tokens of each class, [class, c] its words that occur c <= LEAST times) of all words, and [class, first DEEP
    bits of the hash, tokens, words that occur once, twice and so on below LEAST, all words] of those not known by heart."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = np.zeros((n, 1 + (1 << DEEP), LEAST + 2), np.int64)  # at [class, 0]: of all words
        for batch in batches:
            words, c = batch["word"].to_pylist(), batch["c"].to_numpy()
            of = np.asarray([classes.value.of(w) for w in words], np.int64)
            rest = np.asarray([w not in classes.value.ids for w in words], bool)
            deep = (batch["h"].to_numpy().astype(np.int64) >> HASH - DEEP) + 1
            for some, to in ((c > 0, np.zeros(len(c), np.int64)), ((c > 0) & rest, deep)):
                few = some & (c <= LEAST)
                np.add.at(made, (of[some], to[some], 0), c[some])
                np.add.at(made, (of[few], to[few], c[few]), 1)
                np.add.at(made, (of[some], to[some], LEAST + 1), 1)
        some = np.flatnonzero(made[:, :, 0])
        columns = [pa.array(some), *(pa.array(made[:, :, k].ravel()[some]) for k in range(LEAST + 2))]
        yield pa.RecordBatch.from_arrays(columns, names)

    names = ["at", *(f"n{k}" for k in range(LEAST + 2))]
    rows = totals.select("word", "c", "h").mapInArrow(released(run), ", ".join(f"{x} long" for x in names)).groupBy("at")
    got = rows.agg(*[F.sum(x).alias(x) for x in names[1:]]).toArrow()  # 1 + 2^DEEP for each class at most
    made = np.zeros((n * (1 + (1 << DEEP)), LEAST + 2))
    made[got["at"].to_numpy()] = np.stack([got[x].to_numpy() for x in names[1:]], axis=1)
    made = made.reshape(n, -1, LEAST + 2)
    often = made[:, 0, : LEAST + 1].copy()
    often[:, 0] = 0
    return made[:, 0, 0], often, made[:, 1:]


def weighed_together(classes: Classes, shares: Shares, leaves: np.ndarray) -> np.ndarray:
    """[class, bits of the hash]: what the words weigh that have all their codes in common."""
    weight = leaves[:, :, 0] + sum(leaves[:, :, c] * (shares.weight[c] - c) for c in range(1, LEAST))
    out = np.zeros_like(weight)
    for c, b in enumerate(classes.depth[: classes.n].tolist()):
        out[c, : 1 << b] = weight[c].reshape(1 << b, -1).sum(1)
    return out


def learnt_spelling(words: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mixer = byte_mixer()
        for batch in batches:
            for *_, slots, context, bit in byte_events(batch["word"].to_pylist()):
                mixer.learn(slots, context, bit)
        yield from slice_rows(mixer)

    return words.select("word").mapInArrow(released(run), "at long, raw binary")


def slice_rows(mixer: Mixer) -> Iterator[pa.RecordBatch]:
    for at, raw in mixer.slices():
        yield pa.RecordBatch.from_arrays([pa.array([at], pa.int64()), pa.array([raw], pa.binary())], ["at", "raw"])


NAMES = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "bits_per_byte"]
KINDS = (pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64())


def score_texts(docs: DataFrame, folds: int = FOLDS, held: int = HELD) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte for each row of docs(doc_id, text).

    Tokens are words (A-Z lower-cased) and one end; base_score smooths their training counts by one. score is the log10
    chance that the model gives to the same tokens in their order; bits_per_byte is that in bits, over the bytes of the
    words and one byte for the blank or end behind each. All bits of a word's codes (class, word in its class, hash of a word
    that is not known by heart) are predicted by no context, by the last common word, by the last word and by the last two
    words, whichever words these are. Words that still have all codes in common share by their exact training counts; the
    chance of a word without one follows how it is spelled.

    Null texts are empty; a null doc_id is not held out; repeated rows are counted and scored each; other columns of docs
    play no part. Texts are split once, in blocks, and go on as numbers: a block sends its different words out to be counted
    over the whole corpus and gets back what its words' numbers stand for. Then a text is a row of symbols, which are learnt
    and scored; the mixing model, of a fixed size, is broadcast."""
    spark = docs.sparkSession
    sc = spark.sparkContext
    found = stored(tagged(docs.select(F.col("doc_id").cast("long"), "text"), folds, held), "lm-blocks")
    # the words travel once: each row of a block's word learns how often all blocks have it
    by_word = Window.partitionBy("word").orderBy("block")
    c = F.sum("n").over(by_word.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    listed = found.where("n IS NOT NULL").select("word", "block", "k", c.alias("c"), (F.row_number().over(by_word) == 1).alias("first"))
    listed = stored(listed, "lm-words")
    totals = stored(listed.where("first").select("word", "c"), "lm-totals")
    is_word = "octet_length(word) > 0 AND word <> X'20'"
    of_hash = F.shiftrightunsigned(F.xxhash64("word"), 64 - HASH).cast("int").alias("h")
    real, seen = totals.where(is_word), F.when(F.expr(is_word) & (F.col("c") > 0), F.col("c"))
    special = [F.max(F.when(F.col("word") == F.lit(w), F.col("c"))) for w in (b"", b" ")]
    n, v, ends, size = (int(x or 0) for x in totals.agg(F.sum(seen), F.count(seen), *special).first())
    tokens, different = n + ends, v + (ends > 0)
    top = real.where(F.col("c") >= LEAST).orderBy(F.desc("c"), "word").limit(WORDS)
    frequent = [(bytes(r["word"]), int(r["c"])) for r in top.collect()]  # WORDS at most
    known = np.asarray([c for _, c in frequent], np.int64)
    classes = Classes([w for w, _ in frequent], known.tolist())
    counts, often, leaves = class_counts(real.where("c > 0").select("word", "c", of_hash), sc.broadcast(classes), classes.n)
    shares = Shares.of(counts, often)
    classes = classes.coded(np.append(counts, ends), known, leaves[:, :, 0].sum(1), leaves[:, :, LEAST + 1].sum(1))
    coded, together = sc.broadcast(classes), sc.broadcast(weighed_together(classes, shares, leaves))

    once = real.where("c = 1")
    once = once.repartition(max(1, math.ceil(once.count() / LEARN_WORDS)))
    speller = sc.broadcast(byte_mixer().frozen_from(learnt_spelling(once)))

    def price(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in gathered(batches):
            words, c = batch["word"].to_pylist(), batch["c"].to_numpy()
            symbol = coded.value.symbols(words)
            spelling = np.zeros(len(words))
            fresh = np.flatnonzero(c == 0)
            new, which = np.unique(np.asarray([words[i] for i in fresh.tolist()], object), return_inverse=True)
            spelling[fresh] = spelled(speller.value, new.tolist())[which]
            of, h = coded.value.own[symbol], batch["h"].to_numpy().astype(np.int64)
            rest = np.where(symbol >= len(coded.value.ids), together.value[of, h >> HASH - coded.value.depth[of]], 0.0)
            how = shares.beside(of, c, spelling, rest)
            yield pa.RecordBatch.from_arrays([batch["block"], batch["k"], pa.array(symbol, pa.int32()), batch["c"], batch["h"], pa.array(how, pa.float32())], ["of", "k", "symbol", "c", "h", "chance"])
        coded.value.numbers = None

    back = listed.where(is_word).select("block", "word", "k", "c", of_hash)
    back = back.mapInArrow(released(price), "of long, k int, symbol int, c long, h int, chance float")
    per, end, heart = math.log10(tokens + 1 * (different + 1)), (classes.end, ends), len(classes.ids)
    between = ["doc_id", "n_tokens", "n_known", "base_score", "within", "bytes", "symbols", "codes"]

    def place(own: pa.Table, words: pa.Table) -> pa.Table:
        columns = [words[x].to_numpy() for x in ("k", "symbol", "c", "chance")]
        made = placed(own.to_pydict(), *columns, end, per, words["h"].to_numpy(), heart)
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int64(), pa.binary(), pa.binary())
        return pa.table([pa.array(x, t) for x, t in zip(made, kinds, strict=True)], names=between)

    texts = found.where("n IS NULL").select("block", "docs", "bytes", "ids").groupBy("block").cogroup(back.groupBy("of"))
    texts = stored(texts.applyInArrow(place, "doc_id long, n_tokens long, n_known long, base_score double, within double, bytes long, symbols binary, codes binary"), "lm-texts")
    discard(found, listed, totals)

    mixer = sc.broadcast(word_mixer().frozen_from(learnt_words(texts.coalesce(max(1, math.ceil(size / LEARN_BYTES))), coded, folds, held)))

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            score = batch["within"].to_numpy() + scored(coded.value, mixer.value, texts_of(batch, coded.value))
            bits = -score * math.log2(10) / batch["bytes"].to_numpy()
            ids = batch["doc_id"].to_pylist()
            out = (ids, [d is not None and crc_mod(d, folds) == held for d in ids], batch["n_tokens"], batch["n_known"], [tokens] * len(ids), batch["base_score"], score, bits)
            yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, t) for x, t in zip(out, KINDS, strict=True)], NAMES)

    kind = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, bits_per_byte double"
    return texts.mapInArrow(released(judge), kind)
