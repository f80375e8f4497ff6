"""URL filters: a cascade of Bloom filters that is exact over all keys of the corpus, without joins."""

from __future__ import annotations

import hashlib
import math
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The most bytes that one level may take on the driver and in each worker.
MOST_BYTES = 256 << 20
SLICE = 1 << 16
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))


def host_path(url: str | None) -> tuple[str, str]:
    """Host after the first :// up to /, ?, # or the end, A-Z lower-cased; path from there up to ?, # or the end."""
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    rest = rest.partition("#")[0].partition("?")[0]
    host, slash, path = rest.partition("/")
    return host.encode().lower().decode(), slash + path


def keys_of(host: str, path: str, lengths: Iterable[int]) -> list[tuple[str, str]]:
    """The keys that could be listed for a url, longest first: its host and the domains above it, each with the path's
    starts of the lengths that listed paths have."""
    labels = host.split(".") if host else []
    domains = [".".join(labels[i:]) for i in range(len(labels))]
    starts = [path[:n] for n in lengths if n <= len(path)]
    return sorted(((d, p) for d in domains for p in starts), key=lambda k: (-len(k[0]) - len(k[1]), k))


def digest(key: tuple[str, str]) -> tuple[int, int]:
    raw = hashlib.blake2b("\0".join(key).encode("utf-8", "surrogatepass"), digest_size=16).digest()
    return int.from_bytes(raw[:8], "little"), int.from_bytes(raw[8:], "little") | 1


class Bloom:
    def __init__(self, bits: int, hashes: int, level: int, data: bytearray | None = None):
        self.bits, self.hashes, self.level = bits, hashes, level
        self.data = data if data is not None else bytearray(-(-bits // 8))

    @staticmethod
    def sized(keys: int, rate: float, level: int) -> Bloom:
        bits = max(64, math.ceil(-max(keys, 1) * math.log(rate) / math.log(2) ** 2))
        if bits > 8 * MOST_BYTES:
            raise ValueError(f"a level of {keys} keys needs {bits // 8} bytes; raise MOST_BYTES or the rate")
        return Bloom(bits, max(1, round(bits / max(keys, 1) * math.log(2))) if keys < bits else 1, level)

    def places(self, h: tuple[int, int]) -> Iterator[int]:
        a = (h[0] + (self.level + 1) * 0xD6E8FEB86659FD93) & (1 << 64) - 1
        a ^= a >> 29
        return ((a + i * h[1] & (1 << 64) - 1) % self.bits for i in range(min(self.hashes, 30)))

    def add(self, h: tuple[int, int]) -> None:
        for p in self.places(h):
            self.data[p >> 3] |= 1 << (p & 7)

    def __contains__(self, h: tuple[int, int]) -> bool:
        return all(self.data[p >> 3] >> (p & 7) & 1 for p in self.places(h))


class Cascade:
    """Levels that in turn encode listed keys and the unlisted keys that the level before lets through.

    The number of the first level that refuses a key says which side it is on: exact for every key of the corpus and
    every listed key, as the last level has no false positive left among them."""

    def __init__(self, levels: list[Bloom] | None = None):
        self.levels = levels or []

    def __contains__(self, key: tuple[str, str]) -> bool:
        h = digest(key)
        for n, level in enumerate(self.levels):
            if h not in level:
                return n % 2 == 1
        return len(self.levels) % 2 == 1


def merged(parts: DataFrame, level: Bloom) -> Bloom:
    """ORs the tasks' bit slices by slice, in two steps so that no task reads all of a slice's parts."""

    def union(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: dict[int, np.ndarray] = {}
        for batch in rows:
            for at, raw in zip(batch["at"].to_pylist(), batch["bits"].to_pylist(), strict=True):
                new = np.frombuffer(zlib.decompress(raw), np.uint8)
                got[at] = got[at] | new if at in got else new
        yield pa.RecordBatch.from_arrays([pa.array(got, pa.int64()), pa.array([zlib.compress(v.tobytes(), 1) for v in got.values()], pa.binary())], ["at", "bits"])

    once = parts.repartition("at", F.floor(F.rand(7) * 8)).mapInArrow(union, "at long, bits binary")
    for row in once.toLocalIterator():
        at, new = row["at"] * SLICE, zlib.decompress(row["bits"])
        old = np.frombuffer(bytes(level.data[at : at + len(new)]), np.uint8)
        level.data[at : at + len(new)] = (old | np.frombuffer(new, np.uint8)).tobytes()
    return level


def build_cascade(urls: DataFrame, listed: set[tuple[str, str]], rate: float = 0.01, most_levels: int = 40) -> Cascade:
    """The cascade for `listed` over all keys of urls(url). Two light passes over the urls make each pair of levels."""
    sc = urls.sparkSession.sparkContext
    lengths = sorted({len(p) for _, p in listed})
    sent_list = sc.broadcast(frozenset(listed))
    cascade, inside = Cascade(), set(listed)
    while inside and len(cascade.levels) < most_levels:
        level = Bloom.sized(len(inside), rate, len(cascade.levels))
        for key in inside:
            level.add(digest(key))
        cascade.levels.append(level)
        sent = sc.broadcast(cascade)

        def passed(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[set]:
            """The unlisted keys that all levels so far let through: they would be taken for listed ones."""
            seen: set = set()
            for batch in batches:
                for url in batch["url"].to_pylist():
                    for key in keys_of(*host_path(url), lengths):
                        if key not in sent_list.value and key in sent.value:
                            seen.add(key)
                if len(seen) > 100_000:  # repeated keys do no harm
                    yield seen
                    seen = set()
            yield seen

        def counted(batches, passed=passed):
            for seen in passed(batches):
                yield pa.RecordBatch.from_arrays([pa.array([len(seen)], pa.int64())], ["n"])

        wrong = urls.mapInArrow(counted, "n long").agg(F.sum("n")).first()[0] or 0
        if not wrong:
            break
        # as many as the tasks' keys together at most: too many bits only make the level finer
        empty = Bloom.sized(wrong, rate, len(cascade.levels))

        def encoded(batches, empty=empty, passed=passed):
            own = Bloom(empty.bits, empty.hashes, empty.level)
            for seen in passed(batches):
                for key in seen:
                    own.add(digest(key))
            cut = [(at, part) for at in range(0, len(own.data), SLICE) if any(part := own.data[at : at + SLICE])]
            yield pa.RecordBatch.from_arrays([pa.array([at // SLICE for at, _ in cut], pa.int64()), pa.array([zlib.compress(bytes(x), 1) for _, x in cut], pa.binary())], ["at", "bits"])

        level = merged(urls.mapInArrow(encoded, "at long, bits binary"), empty)
        cascade.levels.append(level)
        inside = {k for k in inside if digest(k) in level}
    if inside and len(cascade.levels) >= most_levels:
        raise ValueError("the cascade did not end; use a lower rate")
    return cascade


def judge_urls(pages: DataFrame, rules: Iterable[tuple[str, str, str]] = RULES, rate: float = 0.01) -> DataFrame:
    """pages(page_id, url) with host, path, rule and verdict.

    rules: (allow or block, host, start of path). A rule fits its host and all subdomains; the longest that fits wins.
    Which of a url's keys are listed is asked of the cascade alone; a url with no listed key is allowed, as it is not on
    the list. Null urls and urls without :// have an empty host and path; repeated rows are judged alike."""
    verdicts = {(h, p): v for v, h, p in rules}
    lengths = sorted({len(p) for _, p in verdicts})
    urls = pages.select("url")
    sc = pages.sparkSession.sparkContext
    cascade = sc.broadcast(build_cascade(urls, set(verdicts), rate))
    blocks = sc.broadcast(build_cascade(urls, {k for k, v in verdicts.items() if v == "block"}, rate))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            split = [host_path(u) for u in batch["url"].to_pylist()]
            rule = [next((k for k in keys_of(h, p, lengths) if k in cascade.value), None) for h, p in split]
            verdict = ["block" if k is not None and k in blocks.value else "allow" for k in rule]
            columns = [[h for h, _ in split], [p for _, p in split], [None if k is None else k[0] + k[1] for k in rule], verdict]
            yield pa.RecordBatch.from_arrays([batch["page_id"], *(pa.array(c, pa.string()) for c in columns)], ["page_id", "host", "path", "rule", "verdict"])

    return pages.select(F.col("page_id").cast("long"), "url").mapInArrow(run, "page_id long, host string, path string, rule string, verdict string")
