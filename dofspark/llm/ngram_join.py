"""N-gram Jaccard join by vertical partitioning, and the classes of texts that its links make."""

from __future__ import annotations

import hashlib
import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import CACHES, discard, release_memory, released, stored
from .components import components

WORDS, PERCENT = 5, 75
CACHED = 100_000
#: Counters of the frequency sketch (a fixed size), counters in a slice, and the count from which a shingle's list is dealt
#: out over many tasks.
COUNTERS, SLICE, WIDE = 1 << 24, 1 << 16, 64
#: Shingles of a set in a fragment of the global order, about, in which the overlaps of a pair are counted.
FRAGMENT = 128
#: Ids that are broadcast at most (8 bytes each); beyond it a shuffled join takes over.
MOST_SENT = 2_000_000
#: Rounds at most that link the members of lists of over LONG texts to one of them, before the pairs that may still link are
#: formed; they end once these lists have at most PAIRS times as many pairs as rows.
ROUNDS, LONG, PAIRS = 12, 16, 1


class Codes(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        code = xxhash.xxh3_64_intdigest(word)
        if len(self) < CACHED:
            self[word] = code
        return code


_codes = Codes()
CACHES.append(_codes)


def words_of(text: str | None) -> list[bytes]:
    """Words between ASCII blanks; bytes.lower() changes A-Z only."""
    return text.encode().lower().split() if text else []


def digest_of(words: list[bytes]) -> bytes:
    return hashlib.blake2b(b" ".join(words), digest_size=16).digest()


def class_of(words: list[bytes], shared: frozenset = frozenset()) -> int:
    """A number for a sequence of words: texts with the same words are one class. The first half of the digest; the
    second half for digests in `shared`, the few whose first half another text has too."""
    digest = digest_of(words)
    return int.from_bytes(digest[8:] if digest in shared else digest[:8], "big", signed=True)


def shingles(words: list[bytes], n: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit codes of runs of n words; fewer words are one run."""
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) < n:
        return np.asarray([int.from_bytes(hashlib.blake2b(b" ".join(words), digest_size=8).digest(), "big")], np.uint64)
    code = np.fromiter(map(_codes.__getitem__, words), np.uint64, len(words))
    last = len(code) - n + 1
    run = code[:last].copy()
    for k in range(1, n):
        run = run * np.uint64(0x9E3779B97F4A7C15) + code[k : last + k]
    run ^= run >> np.uint64(31)
    run *= np.uint64(0xBF58476D1CE4E5B9)
    run ^= run >> np.uint64(29)
    return np.unique(run)


def cuts_for(size: int, fragment: int) -> int:
    """The global order is cut at 2**cuts - 1 pivots for a pair whose larger set has `size` shingles."""
    return max(0, math.ceil(math.log2(size / fragment))) if size else 0


class Order:
    """The global order of shingles, the rarest first: by level of the frequency sketch, then by code."""

    def __init__(self, counts: np.ndarray):
        """counts: of each counter."""
        often = np.zeros(65536, np.int64)  # counters by their count; slice by slice, as numpy widens what it counts or picks by
        for at in range(0, len(counts), SLICE):
            often += np.bincount(counts[at : at + SLICE], minlength=65536)
        value = np.arange(65536)
        mean = float(often @ value) / len(counts)
        of_count = np.minimum(12 * np.log2(np.maximum(value, 1)), 255).astype(np.uint8)
        self.levels = np.empty(len(counts), np.uint8)
        for at in range(0, len(counts), SLICE):
            self.levels[at : at + SLICE] = of_count[counts[at : at + SLICE]]
        self.wide = max(int(of_count[min(65535, int(WIDE + 2 * mean))]), 1)  # from here on lists are dealt out over tasks
        mass = np.bincount(of_count, often * value, 256)
        self.share = mass / max(mass.sum(), 1)
        self.before = np.cumsum(self.share) - self.share

    def level(self, codes: np.ndarray) -> np.ndarray:
        return self.levels[counter(codes)]

    def fragment(self, codes: np.ndarray, cuts: int) -> np.ndarray:
        """Which of 2**cuts fragments each code is in. Pivots are quantiles of all shingles, so that those of fewer cuts are
        among those of more, and fragments hold about as many shingles each."""
        level = self.level(codes)
        at = self.before[level] + self.share[level] * ((codes >> np.uint64(11)).astype(np.float64) * 2.0**-53)
        return np.minimum((at * (1 << cuts)).astype(np.int64), (1 << cuts) - 1)


def prefix_length(n: int, percent: int = PERCENT) -> int:
    """Shingles, first ones in the global order, of which two linked sets must share one."""
    return n - -(-percent * n // 100) + 1 if n else 0


def counter(codes: np.ndarray) -> np.ndarray:
    return (codes >> np.uint64(64 - COUNTERS.bit_length() + 1)).astype(np.int64)


def prefix(codes: np.ndarray, order: Order, percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray]:
    """The first shingles of a set in the global order, and their levels."""
    level = order.level(codes)
    first = np.argsort(level, kind="stable")[: prefix_length(len(codes), percent)]  # codes are sorted already
    return codes[first], level[first]


def texts_and_sketch(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """One pass: a row (doc_id, cid, size) for each document, and slices of the task's counts of shingles (at, bits).

    All shingles of a class are counted, once for each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "cid", "full", "size", "at", "bits"]
        kinds = [pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.binary()]
        seen: dict[bytes, int] = {}
        counts: dict[int, np.ndarray] = {}
        held: list[np.ndarray] = []

        def count() -> None:
            if not held:
                return
            at, n_at = np.unique(counter(np.concatenate(held)), return_counts=True)
            for s in np.split(np.arange(len(at)), np.flatnonzero(np.diff(at // SLICE)) + 1):
                own = counts.setdefault(int(at[s[0]]) // SLICE, np.zeros(SLICE, np.uint16))
                own[at[s] % SLICE] = np.minimum(own[at[s] % SLICE] + n_at[s], 65535)
            held.clear()

        for batch in batches:
            out = [[], [], [], []]
            for doc, text in zip(batch["doc_id"].to_pylist(), batch["text"].to_pylist(), strict=True):
                words = words_of(text)
                full = digest_of(words)
                if full not in seen:
                    codes = shingles(words, n)
                    seen[full] = len(codes)
                    held.append(codes)
                for to, value in zip(out, (doc, int.from_bytes(full[:8], "big", signed=True), full, seen[full]), strict=True):
                    to.append(value)
                if len(held) >= 4096:
                    count()
                if len(seen) > 500_000:
                    seen.clear()
            yield pa.RecordBatch.from_arrays([*(pa.array(x, t) for x, t in zip(out, kinds, strict=False)), pa.nulls(len(out[0]), kinds[4]), pa.nulls(len(out[0]), kinds[5])], names)
        count()
        for at, own in counts.items():
            yield pa.RecordBatch.from_arrays([*(pa.nulls(1, t) for t in kinds[:4]), pa.array([at], kinds[4]), pa.array([zlib.compress(own.tobytes(), 1)], kinds[5])], names)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(released(run), "doc_id long, cid long, full binary, size long, at long, bits binary")


def global_order(parts: DataFrame) -> Order:
    """From the slices of all tasks: COUNTERS bytes, whatever the input is. Other shingles with the same counter only blur
    the order a little."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: dict[int, np.ndarray] = {}
        for batch in batches:
            for at, raw in zip(batch["at"].to_pylist(), batch["bits"].to_pylist(), strict=True):
                new = np.frombuffer(zlib.decompress(raw), np.uint16).astype(np.uint32)
                got[at] = np.minimum(got[at] + new, 65535) if at in got else new
        yield pa.RecordBatch.from_arrays([pa.array(got, pa.int64()), pa.array([zlib.compress(v.astype(np.uint16).tobytes(), 1) for v in got.values()], pa.binary())], ["at", "bits"])

    slices = parts.where("at IS NOT NULL").select("at", "bits")
    slices = slices.repartition("at", F.pmod(F.xxhash64("bits"), F.lit(16))).mapInArrow(add, "at long, bits binary")
    counts = np.zeros(COUNTERS, np.uint16)
    for row in slices.repartition("at").mapInArrow(add, "at long, bits binary").toLocalIterator():
        counts[row["at"] * SLICE : (row["at"] + 1) * SLICE] = np.frombuffer(zlib.decompress(row["bits"]), np.uint16)
    order = Order(counts)
    del counts
    release_memory()
    return order


def shared_prefixes(docs: DataFrame, order, doubles, n: int, percent: int) -> DataFrame:
    """token, cid, pos, ends of the shingles in prefixes of two classes at least; pos is the place in the class's order. A
    row with `ends` is a class's own: its token is where its prefix ends in the global order."""

    def post(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            tokens, owners, places, frequent = [], [], [], []
            for text in batch["text"].to_pylist():
                words = words_of(text)
                cid = class_of(words, doubles.value)
                if not words or cid in seen:
                    continue
                seen.add(cid)
                codes, level = prefix(shingles(words, n), order.value, percent)
                end = (int(level[-1]) << 55) + (int(codes[-1]) >> 9)
                tokens += [codes.view(np.int64), np.asarray([end], np.int64)]
                owners.append(np.full(len(codes) + 1, cid, np.int64))
                places.append(np.arange(len(codes) + 1, dtype=np.int32))
                frequent.append(np.append(np.where(level >= order.value.wide, cid & 63, -1), -2).astype(np.int32))
                if len(seen) > 500_000:
                    seen.clear()
            if tokens:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (tokens, owners, places, frequent)], ["token", "cid", "pos", "part"])

    def shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by token and cid. A rare shingle is dropped if its run has one class; repeats go."""
        carry: tuple | None = None  # the last row's token, cid, and whether that row is out already

        def rows(token, cid, pos, ends=False):
            return pa.RecordBatch.from_arrays([pa.array(token, pa.int64()), pa.array(cid, pa.int64()), pa.array(pos, pa.int32()), pa.array([ends] * len(token), pa.bool_())], ["token", "cid", "pos", "ends"])

        for batch in batches:
            token, cid, pos, part = (batch[k].to_numpy() for k in range(4))
            if (own := part == -2).any():
                yield rows(token[own], cid[own], pos[own], True)
                token, cid, pos, part = token[~own], cid[~own], pos[~own], part[~own]
            if not len(token):
                continue
            same_token, same = np.zeros(len(token), bool), np.zeros(len(token), bool)
            same_token[1:] = token[1:] == token[:-1]
            same[1:] = same_token[1:] & (cid[1:] == cid[:-1])
            if carry is not None and carry[0] == token[0]:
                same[0] = carry[1] == cid[0] and carry[2]
                same_token[0] = carry[1] != cid[0] or carry[2]  # else the row stands in for the one held back
                if carry[1] != cid[0] and not carry[2]:
                    yield rows([carry[0]], [carry[1]], [carry[3]])  # held back: until now its run had one class
            # a row's run has another class before it, or the next different row is of the same token
            new = np.flatnonzero(~same)
            after = np.zeros(len(token), bool)
            after[new[:-1]] = same_token[new[1:]] if len(new) > 1 else False
            out = ~same & ((part >= 0) | same_token | after)
            yield rows(token[out], cid[out], pos[out])
            if len(new):
                carry = (token[-1], cid[-1], bool(out[new[-1]]), pos[new[-1]])

    posted = docs.select("text").mapInArrow(released(post), "token long, cid long, pos int, part int")
    dealt = posted.repartition("token", "part").sortWithinPartitions("token", "cid", "part")
    return dealt.mapInArrow(released(shared), "token long, cid long, pos int, ends boolean")


def enough(low: Column, a: Column, b: Column, percent: int) -> Column:
    """Whether an overlap of `low` links sets of sizes a and b."""
    return low * 100 >= (a + b - low) * percent


def least_overlap(na: Column, nb: Column, percent: int) -> Column:
    return F.ceil((na + nb) * percent / F.lit(100.0 + percent) - 1e-6)


def placed(size_a: str, size_b: str, pos_a: str, pos_b: str, percent: int) -> Column:
    """Whether a shared shingle at these places can be the first one that two linking sets share: what is left of either
    set from there on must do for the overlap, and sizes must be alike."""
    na, nb = F.col(size_a), F.col(size_b)
    least = least_overlap(na, nb, percent)
    return (F.least(na, nb) * 100 >= F.greatest(na, nb) * percent) & (na - F.col(pos_a) >= least) & (nb - F.col(pos_b) >= least)


def possible(a: str, b: str, both: Column, percent: int) -> Column:
    """Whether sets of structs a and b (size, ends) that share `both` shingles of their prefixes can link.

    All shared shingles up to where the first of the two prefixes ends lie in both prefixes. So the overlap is at most
    `both` and what lies behind that prefix in its set."""
    na, nb = F.col(f"{a}.size"), F.col(f"{b}.size")
    behind = lambda n: F.floor((n * percent + 99) / 100) - 1
    first = F.when(F.col(f"{a}.ends") < F.col(f"{b}.ends"), behind(na)).when(F.col(f"{a}.ends") > F.col(f"{b}.ends"), behind(nb)).otherwise(F.greatest(behind(na), behind(nb)))
    return enough(F.least(both + first, na, nb), na, nb, percent)


def verified(docs: DataFrame, texts: DataFrame, pairs: DataFrame, order, doubles, n: int, percent: int) -> DataFrame:
    """a, b of the pairs(a, b, na, nb) that link: the sets are cut at the pivots of the global order, overlaps are counted
    fragment by fragment and summed for each pair."""
    fragment = FRAGMENT
    wanted = stored(pairs.select(F.explode(F.array("a", "b")).alias("cid")).distinct(), "join-wanted")
    holders = stored(texts.join(wanted, "cid").groupBy("cid").agg(F.min("doc_id").alias("doc_id")), "join-holders")
    few = F.broadcast(holders) if holders.count() <= MOST_SENT else holders
    rows = docs.select(F.col("doc_id").cast("long"), "text")
    found = rows.join(few, "doc_id").select("cid", "text")
    unnamed = not holders.where("doc_id IS NULL").isEmpty()
    if unnamed:  # classes that only rows without a doc_id have
        found = found.unionByName(rows.where("doc_id IS NULL").select(F.lit(None).cast("long").alias("cid"), "text"))

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cids, parts, arrays = [], [], []
            for cid, text in zip(batch["cid"].to_pylist(), batch["text"].to_pylist(), strict=True):
                words = words_of(text)
                own = class_of(words, doubles.value)
                if cid is None:
                    cid = own
                elif own != cid:  # another row with that doc_id
                    continue
                codes = shingles(words, n)
                for cuts in range(cuts_for(len(codes), fragment), cuts_for(100 * len(codes) // percent, fragment) + 1):
                    part = order.value.fragment(codes, cuts)
                    by = np.argsort(part, kind="stable")
                    starts = np.flatnonzero(np.diff(part[by], prepend=-1))
                    for at, own_codes in zip(part[by[starts]].tolist(), np.split(codes[by], starts[1:]), strict=True):
                        cids.append(cid)
                        parts.append((cuts << 40) + at)
                        arrays.append(own_codes.view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(cids, pa.int64()), pa.array(parts, pa.int64()), pa.array(arrays, pa.list_(pa.int64()))], ["cid", "part", "codes"])

    cut = found.mapInArrow(released(segments), "cid long, part long, codes array<bigint>")
    cut = stored((cut.join(wanted, "cid", "left_semi") if unnamed else cut).dropDuplicates(["cid", "part"]), "join-segments")
    left, right = cut.select(F.col("cid").alias("a"), "part", F.col("codes").alias("left")), cut.select(F.col("cid").alias("b"), "part", F.col("codes").alias("right"))
    cuts = F.greatest(F.lit(0), F.ceil(F.log2(F.greatest("na", "nb") / F.lit(float(fragment))))).cast("long")
    cutting = pairs.withColumn("cuts", cuts).join(left.withColumn("cuts", F.shiftright("part", 40)), ["a", "cuts"])
    counted = cutting.join(right, ["b", "part"]).select("a", "b", "na", "nb", F.size(F.array_intersect("left", "right")).cast("long").alias("n"))
    summed = counted.groupBy("a", "b", "na", "nb").agg(F.sum("n").alias("n"))
    out = stored(summed.where(enough(F.col("n"), F.col("na"), F.col("nb"), percent)).select("a", "b"), "join-links")
    discard(wanted, holders, cut)
    return out


def shared_digests(texts: DataFrame) -> DataFrame:
    """full: digests whose first half another text has too, but the least of each; of 10**10 texts some dozens."""
    half = F.conv(F.hex(F.substring("full", 1, 8)), 16, -10).cast("long").alias("half")
    several = texts.groupBy(half).agg(F.min("full").alias("low"), F.max("full").alias("high")).where("low <> high").select("half")
    found = texts.select(half, "full").join(several, "half").distinct()
    return found.groupBy("half").agg(F.sort_array(F.collect_set("full")).alias("all")).select(F.explode(F.slice("all", 2, 1 << 20)).alias("full"))


def links(docs: DataFrame, n: int = WORDS, percent: int = PERCENT) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(texts, classes, labels): texts(doc_id, cid, size) for each row, classes(cid, size) for each different sequence of
    words, labels(cid, label) for the classes that have links, with the least cid that their links reach.

    All shingles have one global order, the rarest first, as a sketch of fixed size over all documents counts them.
    Linked sets share a shingle in the front part of both, so only the lists of those name candidates; for these the
    whole sets are cut into fragments of the order (see verified). The order only decides how many candidates there are,
    never which links are found. Large lists of near copies are not paired off: rounds link the members of a list to its
    most central one, and only pairs that may link and that the links found so far leave apart go on."""
    sc = docs.sparkSession.sparkContext
    made = stored(texts_and_sketch(docs, n, percent), "join-texts")
    order = sc.broadcast(global_order(made))
    texts = made.where("at IS NULL").select("doc_id", "cid", "full", "size")
    classes = stored(texts.groupBy("cid").agg(F.max("size").alias("size"), F.min("full").alias("low"), F.max("full").alias("high")), "join-classes")
    shared = not classes.where("low <> high").isEmpty()
    doubles = sc.broadcast(frozenset(bytes(r["full"]) for r in shared_digests(texts).collect()) if shared else frozenset())
    if doubles.value:
        other = F.conv(F.hex(F.substring("full", 9, 8)), 16, -10).cast("long")
        texts = texts.withColumn("cid", F.when(F.col("full").isin(list(doubles.value)), other).otherwise(F.col("cid")))
        classes = stored(texts.groupBy("cid").agg(F.max("size").alias("size")), "join-classes")
    classes = classes.select("cid", "size")
    posted = stored(shared_prefixes(docs, order, doubles, n, percent), "join-prefixes")
    ends = posted.where("ends").groupBy("cid").agg(F.max("token").alias("ends"))
    own = posted.where("NOT ends").groupBy("cid").agg(F.collect_set("token").alias("tokens"))
    own = stored(own.join(ends, "cid").join(classes, "cid").select("cid", F.struct("size", "ends").alias("set"), "tokens"), "join-own")
    lists = stored(posted.where("NOT ends").groupBy("token", "cid").agg(F.min("pos").alias("pos")).join(classes, "cid"), "join-lists")
    discard(posted)
    labels = stored(docs.sparkSession.createDataFrame([], "cid long, label long"), "join-labels")
    wide = stored(lists.groupBy("token").agg(F.count("*").alias("k")).where(f"k > {LONG}").select("token"), "join-wide")
    small = lists.join(wide, "token", "left_anti")

    def judged(pairs: DataFrame) -> DataFrame:
        """pairs(a, b), a pair once: the ones that link."""
        x, y = own.select(F.col("cid").alias("a"), F.col("set").alias("sa"), F.col("tokens").alias("ta")), own.select(F.col("cid").alias("b"), F.col("set").alias("sb"), F.col("tokens").alias("tb"))
        both = pairs.join(x, "a").join(y, "b").withColumn("both", F.size(F.array_intersect("ta", "tb")))
        both = stored(both.where(possible("sa", "sb", F.col("both"), percent)).select("a", "b", F.col("sa.size").alias("na"), F.col("sb.size").alias("nb")), "join-candidates")
        out = verified(docs, texts, both, order, doubles, n, percent)
        discard(both)
        return out

    def labelled(pairs: DataFrame) -> DataFrame:
        """pairs(a, b) with the labels la and lb of their ends, where these differ."""
        la, lb = labels.select(F.col("cid").alias("a"), F.col("label").alias("la")), labels.select(F.col("cid").alias("b"), F.col("label").alias("lb"))
        out = pairs.join(la, "a", "left").join(lb, "b", "left").select("a", "b", F.coalesce("la", "a").alias("la"), F.coalesce("lb", "b").alias("lb"))
        return out.where("la <> lb")

    def taken_in(found: DataFrame) -> DataFrame:
        """The labels once the links found are known: labels are joined, not all their members."""
        new = components(labelled(found).select(F.col("la").alias("a"), F.col("lb").alias("b")).distinct())
        old = labels.join(new.select(F.col("cid").alias("label"), F.col("label").alias("to")), "label", "left").select("cid", F.coalesce("to", "label").alias("label"))
        out = stored(old.unionByName(new.join(labels, "cid", "left_anti")), "join-labels")
        discard(found, labels, new)
        return out

    def open_lists(rows: DataFrame) -> DataFrame:
        """rows(token, cid, pos, size, label) without lists of one label, and without members that can be linked to none of
        their list: too little of their set is left for an overlap with even the smallest set there."""
        of = rows.groupBy("token").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.min("size").alias("least")).where("low <> high").select("token", "least")
        least = F.greatest(F.col("least"), F.ceil(F.col("size") * percent / 100))
        return rows.join(of, "token").where(F.col("size") - F.col("pos") >= least_overlap(F.col("size"), least, percent)).drop("least")

    apart = stored(open_lists(lists.join(wide, "token").withColumn("label", F.col("cid"))), "join-apart")
    before = float("inf")
    rows = max(apart.count(), 100_000)
    for turn in range(ROUNDS):
        # the most central member first: in front of the shingle it has the fewest that are rarer
        first = F.col("pos") if turn == 0 else F.lit(0)
        own_label = apart.groupBy("token", "label").agg(F.count("*").alias("c"), F.min(F.struct(first.alias("x"), F.xxhash64("cid", F.lit(turn)).alias("y"), "cid", "label", "size", "pos")).alias("hub"))
        rest = own_label.groupBy("token").agg(F.sum("c").alias("k"), F.sum(F.col("c") * F.col("c")).alias("same"), F.min("hub").alias("hub")).where("k * k > same")
        rest = stored(rest.select("token", "hub", ((F.col("k") * F.col("k") - F.col("same")) / 2).alias("pairs")), "join-hubs")
        now = rest.agg(F.sum("pairs")).first()[0] or 0
        if now <= PAIRS * rows and turn or not now or now > 0.9 * before:  # few enough, or no longer falling
            discard(rest)
            break
        before = now
        pairs = apart.join(rest.select("token", "hub"), "token").where((F.col("label") != F.col("hub.label")) & placed("size", "hub.size", "pos", "hub.pos", percent))
        found = judged(pairs.select(F.least("cid", "hub.cid").alias("a"), F.greatest("cid", "hub.cid").alias("b")).distinct())
        discard(rest)
        if found.isEmpty():
            discard(found)
            break
        labels = taken_in(found)
        last, apart = apart, stored(open_lists(apart.drop("label").join(labels, "cid", "left").select("token", "cid", "pos", "size", F.coalesce("label", "cid").alias("label"))), "join-apart")
        discard(last)

    def paired(part: DataFrame, label: bool) -> DataFrame:
        x, y = (part.select("token", *[F.col(c).alias(f"{c}_{k}") for c in part.columns if c != "token"]) for k in "ab")
        near = (F.col("cid_a") < F.col("cid_b")) & placed("size_a", "size_b", "pos_a", "pos_b", percent)
        near = near & (F.col("label_a") != F.col("label_b")) if label else near
        return x.join(y, "token").where(near).select(F.col("cid_a").alias("a"), F.col("cid_b").alias("b"))

    rest = labelled(paired(small, False).unionByName(paired(apart, True)).distinct()).select("a", "b")
    labels = taken_in(judged(rest))
    discard(own, lists, wide, apart)
    return texts, classes, labels


def near_duplicates(docs: DataFrame, n: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of docs(doc_id, text).

    Words are lower-cased (A-Z) runs between ASCII blanks; sets are of distinct runs of n words, or all words as one if
    there are fewer. Two rows link when their overlap is at least percent of their union. component_id is the least
    doc_id that links reach; rows without words link with nothing and are their own. Rows with the same words are one
    class, so repeated rows cost one; a null doc_id takes part and never names a component unless no other is there."""
    texts, classes, labels = links(docs, n, percent)
    named = texts.where("size > 0").groupBy("cid").agg(F.min("doc_id").alias("least"))
    named = named.join(labels, "cid", "left").withColumn("label", F.coalesce("label", "cid"))
    least = named.groupBy("label").agg(F.min("least").alias("component_id"))
    of = named.join(least, "label").select("cid", "component_id")
    out = texts.join(of, "cid", "left")
    return out.select("doc_id", F.col("size").alias("n_shingles"), F.when(F.col("size") == 0, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def one_of_each(docs: DataFrame, n: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """The rows of docs without near duplicates: of each component one row stays, the one with the least doc_id (a null
    one only if there is no other), then the least class of text, then the least values of its columns. Rows without
    words all stay. Rows are told apart by doc_id and class, never by doc_id alone."""
    spark, names = docs.sparkSession, docs.columns
    texts, classes, labels = links(docs, n, percent)
    rows = texts.where("size > 0").groupBy("cid", "doc_id").agg(F.count("*").alias("rows"))
    rows = stored(rows.join(labels, "cid", "left").withColumn("label", F.coalesce("label", "cid")), "join-rows")
    stays = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "cid")).alias("stays")
    several = rows.groupBy("label").agg(F.sum("rows").alias("all"), stays).where("all > 1").select("label", "stays")
    judged = rows.join(several, "label").withColumn("own", F.col("doc_id").eqNullSafe(F.col("stays.doc_id")) & (F.col("cid") == F.col("stays.cid")))
    judged = stored(judged.where("NOT own OR rows > 1").select(F.col("doc_id").alias("_d"), F.col("cid").alias("_c"), "own"), "join-judged")
    known = spark.sparkContext.broadcast(frozenset(bytes(r["full"]) for r in shared_digests(texts).collect()))  # some dozens at most
    kind = docs.select("*", F.lit(0).cast("long").alias("_class")).schema

    def tag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cids = [class_of(words_of(t), known.value) for t in batch["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cids, pa.int64())], [*batch.schema.names, "_class"])

    tagged = docs.mapInArrow(released(tag), kind)
    on = F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("_class") == F.col("_c"))
    gone = tagged.join(judged, on, "left_anti").select(*names)
    again = tagged.join(judged.where("own"), on, "left_semi").groupBy("doc_id", "_class").agg(F.min(F.struct(*names)).alias("one"))
    return gone.unionByName(again.select("one.*"))
