"""The pipeline's run against a version of each stage in plain Python, on tables with nulls, copies and repeated ids."""

import hashlib
import math
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

import corpus_pipeline as P
from dofspark.llm import quality
from dofspark.llm.ngram_join import class_of, words_of
from dofspark.llm.queries import vocabulary

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
GOOD, BAD = "a clear report on rivers bridges and roads that people read".split(), "click here win cash now free offer buy cheap pills".split()
LINE = "this line of text stands in many of the documents"


def text(words, n, seed):
    rng = np.random.default_rng(seed)
    return " ".join(f"{words[int(rng.integers(len(words)))]}{int(rng.integers(40))}" for _ in range(n))


ROWS = [(k, text(GOOD, 40 + k, k), "en", "abc"[k % 3]) for k in range(30)]
ROWS += [(100 + k, text(BAD, 40, 100 + k), "en", "b") for k in range(20)]
ROWS += [(200 + k, f"{text(GOOD, 30, 200 + k)}\n{LINE}\n{text(GOOD, 30, 300 + k)}", "en", "c") for k in range(4)]
ROWS += [(300, ROWS[1][1], "en", "a"), (301, ROWS[1][1].upper(), "en", "b"), (302, ROWS[25][1] + " more", "en", None)]  # copies, and a near one
ROWS += [(7, ROWS[1][1], "en", "a"), (7, text(GOOD, 50, 77), "en", "a")]  # one id: a copy of another text, and a text of its own
ROWS += [(400, text(GOOD, 44, 44), "en", "b")] * 2 + [(None, text(GOOD, 45, 45), "en", "c"), (None, ROWS[2][1], None, None)]
ROWS += [(401, None, None, "a"), (402, "", "en", "b"), (402, "", "en", "b"), (403, " \n ", "en", "b"), (404, text(GOOD, 6000, 4), "en", "c")]
LABELS = [(k, 1, 0) for k in range(30)] + [(100 + k, 0, 0) for k in range(20)] + [(None, 1, 0), (3, None, 0)]


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("tables")
    docs = spark.createDataFrame([(*r, len(r[1] or "")) for r in ROWS], SCHEMA)
    docs.selectExpr("*", "1 AS _class", "'x' AS score", "2 AS _key").repartition(3).write.parquet(f"file://{path}/documents.parquet")  # names that clash
    spark.createDataFrame(LABELS, "doc_id long, quality int, toxic int").write.parquet(f"file://{path}/labels.parquet")
    return f"file://{path}"


def good_ones(rows):
    held = lambda d: zlib.crc32(str(d).encode()) % 5 == 0
    label = {d: q for d, q, _ in LABELS if d is not None and q is not None and not held(d)}
    seen = sorted((r[0], label[r[0]], quality.features(r[1]).tobytes()) for r in rows if r[0] in label)
    model = quality.fit([np.frombuffer(f, np.uint32) for *_, f in seen], np.asarray([q for _, q, _ in seen]))
    return [r for r in rows if model.score(r[1]) >= 0.3]


def without_lines(rows):
    key = lambda x: x.strip(" \t\n\x0b\f\r").encode().lower()
    holders = defaultdict(set)
    for d, t, *_ in rows:
        for x in (t or "").split("\n"):
            if len(key(x).decode()) >= 20:
                holders[key(x)].add(d)
    out = []
    for d, t, *rest in rows:
        gone = lambda x, d=d: len(h := holders.get(key(x), set())) >= 3 and (best := max((i for i in h if i is not None), default=None)) is not None and (d is None or d < best)
        lines = (t or "").split("\n")
        kept = [x for x in lines if not gone(x)]
        out.append((d, t if len(kept) == len(lines) else "\n".join(kept), *rest))
    return out


def one_of_each(rows):
    sets = [frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if (w := words_of(r[1])) else frozenset() for r in rows]
    label = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 75 * len(sets[i] | sets[j]):
                label = [label[j] if x == label[i] else x for x in label]
    groups = defaultdict(list)
    for k, r in enumerate(rows):
        groups[label[k] if sets[k] else ("alone", k)].append(r)
    order = lambda r: (r[0] is None, r[0] or 0, class_of(words_of(r[1])))
    return [min(g, key=order) for g in groups.values()]


def mix(rows):
    size = lambda r: len((r[1] or "").encode().split())
    own = Counter()
    for r in rows:
        own[r[3]] += size(r)
    order = sorted(own, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    everything, capped = sum(own.values()), set()
    while True:
        left, free = everything * 150 - 200 * sum(own[s] for s in capped), [s for s in order if s not in capped]
        over = {s for s in free if left * weight[s] >= own[s] * 200 * sum(weight[x] for x in free)}
        if not over:
            break
        capped |= over
    target = {s: float(2 * own[s]) if s in capped else float(weight[s] * left) / float(100 * sum(weight[x] for x in free)) for s in order}
    out = []
    for s in order:
        rate = target[s] / own[s] if own[s] else 0.0
        u = int(hashlib.md5(f"mix:{s or ''}".encode()).hexdigest()[:8], 16) / 2**32
        for rank, r in enumerate(sorted((r for r in rows if r[3] == s), key=lambda r: (size(r), r[0] is not None, r[0] or 0))):
            out += [r] * (math.floor((rank + 1) * rate + u) - math.floor(rank * rate + u))
    return out


def packed(rows, capacity=4096):
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(vocabulary())
    pieces, room = Counter(), []
    lengths = []
    for r in rows:
        ids = [*model.encode(r[1] or "", add_special_tokens=False).ids, 1]
        for k in range(0, len(ids), capacity):
            part = ids[k : k + capacity]
            pieces[r[0], k // capacity, k, len(part), zlib.crc32(np.asarray(part, "<u4").tobytes())] += 1
            lengths.append(len(part))
    for n in sorted(lengths, reverse=True):
        fit = [k for k in range(len(room)) if room[k] >= n]
        if fit:
            room[min(fit, key=lambda k: room[k])] -= n
        else:
            room.append(capacity - n)
    return pieces, len(room)


def rows_of(df):
    return Counter((r["doc_id"], r["text"] or "", r["lang"], r["source"]) for r in df.collect())


def counted(rows):
    return Counter((d, t or "", lang, source) for d, t, lang, source in rows)


def test_stages_against_brute_force(spark, tables, tmp_path):
    docs = spark.read.parquet(f"{tables}/documents.parquet")
    want = [tuple(r) for r in ROWS]
    for (name, stage), force in zip(P.STAGES[:4], (good_ones, without_lines, one_of_each, mix), strict=True):
        before = want
        want = force(want)
        out = stage(spark, docs, tables)
        assert out.columns == P.COLUMNS
        out.write.parquet(f"file://{tmp_path}/{name}")
        docs = spark.read.parquet(f"file://{tmp_path}/{name}")
        assert rows_of(docs) == counted(want), name
        assert before != want or name == "quality", name
    pieces, bins = packed(want)
    for rows in (P.STAGES[4][1](spark, docs, tables).collect(), P.run(spark, tables).collect()):
        assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == pieces
        filled = defaultdict(list)
        for r in rows:
            filled[r["sequence_id"]].append((r["offset"], r["length"]))
        assert len(filled) == bins
        for own in filled.values():
            at = 0
            for offset, length in sorted(own):
                assert offset == at
                at += length
            assert at <= 4096


def test_near_duplicates_lose_no_text(spark):
    a, b, c = text(GOOD, 40, 1), text(GOOD, 40, 2), text(GOOD, 40, 3)
    docs = spark.createDataFrame([(1, a, "en", "s", 1), (7, a, "en", "s", 1), (7, b, "en", "s", 1), (9, c, "en", "s", 1), (9, c, "en", "s", 1), (None, a + " x", "en", "s", 1)], SCHEMA)
    assert rows_of(P.drop_near_duplicates(spark, docs, "")) == counted([(1, a, "en", "s"), (7, b, "en", "s"), (9, c, "en", "s")])


def test_empty_table(spark, tmp_path):
    spark.createDataFrame([], SCHEMA).write.parquet(f"file://{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"file://{tmp_path}/labels.parquet")
    assert P.run(spark, f"file://{tmp_path}").count() == 0
