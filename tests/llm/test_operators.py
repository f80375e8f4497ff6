"""Small tables with nulls, empty and long texts, ties, repeated rows and extra columns, against brute force."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from dofspark.llm import exact_dedup, fingerprint, html_extract, line_dedup, lm_score, mixing, ngram_join, packing, quality, url_filter
from dofspark.llm.common import split_words
from dofspark.llm.queries import vocabulary

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LINE = "a line that is long enough to count here"
BASE = " ".join(f"word{i}" for i in range(60))


def words(n, seed):
    return " ".join(f"w{(seed * 7919 + i * 104729) % 997}" for i in range(n))


ROWS = [
    (1, f"{LINE}\nown one", "en", "b"), (2, f"  {LINE.upper()}\t\nown two\n{LINE}", "en", "a"), (3, f"{LINE}\n", "en", None), (4, None, None, None), (5, "", "de", "a"), (5, "", "de", "a"),
    (6, BASE, "en", "a"), (7, BASE.replace("word30", "other"), "en", "b"), (8, BASE.upper(), "en", "a"), (None, BASE, "en", "c"), (9, "few words", "fr", "c"), (10, "Few  Words", "fr", "c"),
    (11, words(30_000, 3), "en", "b"), (12, "x" * 5000, "en", "b"), (13, "\n\n", "en", "b"), (14, words(40, 5), "en", "b"), (14, words(40, 5), "en", "b"),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(*r, None) for r in ROWS], SCHEMA).repartition(3).withColumn("_text", F.lit(1)).withColumn("score", F.lit("x")).withColumn("_key", F.lit(2))


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


def test_line_dedup(docs, nothing):
    key = lambda line: line.strip(" \t\n\x0b\f\r").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    holders = defaultdict(set)
    for doc, text, *_ in ROWS:
        for line in (text or "").split("\n"):
            if len(key(line)) >= 20:
                holders[key(line)].add(doc)
    gone = lambda doc, line: len(holders[key(line)]) >= 3 and (keep := max((d for d in holders[key(line)] if d is not None), default=None)) is not None and (doc is None or doc < keep)
    want = Counter()
    for doc, text, *_ in ROWS:
        lines = (text or "").split("\n")
        kept = [x for x in lines if not gone(doc, x)]
        want[doc, len(lines), len(lines) - len(kept), "\n".join(kept)] += 1
    got = Counter((r["doc_id"], r["n_lines"], r["n_dropped"], r["text"] or "") for r in line_dedup.dedup_lines(docs).collect())
    assert got == want
    assert line_dedup.dedup_lines(nothing).count() == 0


def test_keep_bitmaps(spark):
    lines = [f"a line of its own that is long enough {k}" for k in range(130)]
    rows = [(k, "\n".join([LINE, *lines[:n], LINE])) for k, n in ((1, 130), (2, 62), (3, 5))]
    got = {r["doc_id"]: r for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for doc, text in rows:
        r, whole = got[doc], text.split("\n")
        words = {w["word"]: w["bits"] & (1 << 64) - 1 for w in r["keep"]} if r["keep"] is not None else {}
        kept = [x for k, x in enumerate(whole) if words.get(k // 64, (1 << 64) - 1) >> k % 64 & 1]
        assert "\n".join(kept) == r["text"] and len(kept) == r["n_lines"] - r["n_dropped"]
        assert sum(bin(w).count("1") for w in words.values()) <= r["n_lines"]


def test_exact_dedup(docs, nothing, spark):
    lower = lambda t: (t or "").encode().lower()
    groups = defaultdict(list)
    for doc, text, *_ in ROWS:
        groups[lower(text)].append(doc)
    best = {t: max((d for d in ids if d is not None), default=None) for t, ids in groups.items()}
    want = Counter((doc, best[lower(text)], len(groups[lower(text)]), hashlib.sha256(lower(text)).hexdigest()) for doc, text, *_ in ROWS)
    rows = exact_dedup.exact_groups(docs, capacity=2).collect()
    assert Counter((r["doc_id"], r["keep_id"], r["group_size"], r["text_sha256"]) for r in rows) == want
    kept = [r for r in rows if r["kept"]]
    assert len(kept) == len(groups) and all(r["doc_id"] == r["keep_id"] for r in kept)
    assert exact_dedup.exact_groups(nothing).count() == 0
    d = exact_dedup.Directory({0: 10, 1: 3, 4095: 9}, capacity=5)
    assert d.depth == 12 and len(d.owners()) == 4096 and (np.diff(d.owners()) >= 0).all() and d.owners()[0] != d.owners()[1]


def test_directory_looks_at_more_bits(spark):
    """Keys that share their first bits are told apart by later ones; copies of one key can't be."""
    rows = [(k << 44,) for k in range(64)] + [(1 << 62,)] * 50
    made, bits = exact_dedup.directory(spark.createDataFrame(rows, "h long"), 8)
    assert bits == 20
    owner = made.owners()
    sizes = Counter(int(owner[h >> 64 - bits]) for (h,) in rows)
    assert max(sizes.values()) == 50 and sum(sizes.values()) == 114 and all(n <= 8 for n in sizes.values() if n != 50)


def test_chains_compare_bytes(spark):
    import zstandard

    a, b = bytearray(zstandard.compress(b"a" * 500, 1)), bytearray(zstandard.compress(b"b" * 500, 1))
    other = bytearray(zstandard.ZstdCompressor(level=1, write_checksum=True).compress(b"a" * 500))
    assert other != a
    owned = spark.createDataFrame([(1, 5, a, 0), (2, 5, b, 0), (3, 5, other, 0), (4, 6, a, 0)], "part long, h long, z binary, bucket int").coalesce(1)
    links = {r["part"]: (r["h"], r["link"]) for r in exact_dedup.chained(owned).collect()}
    assert links[1] == links[3] != links[2] and links[4] == (6, 0)


def test_exact_dedup_of_copies_over_batches(spark):
    rows = [(k, f"Text {k % 7}" if k % 3 else "the hot one") for k in range(3000)]
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.exact_groups(spark.createDataFrame(rows, "doc_id long, text string").repartition(2)).collect()}
    by = defaultdict(list)
    for k, t in rows:
        by[t.lower()].append(k)
    assert got == {k: (max(by[t.lower()]), len(by[t.lower()]), k == max(by[t.lower()])) for k, t in rows}


def test_mixing(docs, nothing):
    rows = mixing.mix_copies(docs).collect()
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0d]+", t or ""))
    own = Counter()
    for _, text, _, source in ROWS:
        own[source] += size(text)
    order = sorted(own, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    target, left, free = {}, 1.5 * sum(own.values()), set(order)
    while over := [s for s in free if left * weight[s] / sum(weight[x] for x in free) >= 2 * own[s]]:
        for s in over:
            target[s] = 2 * own[s]
            left -= 2 * own[s]
            free.discard(s)
        if not free:
            break
    target |= {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
    assert len(rows) == len(ROWS)
    for r in rows:
        assert r["source_size"] == own[r["source"]] and r["target"] == pytest.approx(target[r["source"]]) and 0 <= r["taken"] <= 2 * r["size"]
    assert sorted(map(str, rows)) == sorted(map(str, mixing.mix_copies(docs).collect()))
    assert mixing.mixed(docs).count() == sum(r["copies"] for r in rows)
    assert mixing.mix_copies(nothing).count() == 0 and mixing.mixed(nothing).count() == 0


def components_by_force(rows):
    sets = [frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if (w := (t or "").encode().lower().split()) else frozenset() for _, t, *_ in rows]
    label = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 75 * len(sets[i] | sets[j]):
                label = [label[j] if x == label[i] else x for x in label]
    least = {k: min((rows[i][0] for i in range(len(rows)) if label[i] == k and rows[i][0] is not None), default=None) for k in set(label)}
    return Counter((doc, len(sets[i]), least[label[i]] if sets[i] else doc) for i, (doc, *_) in enumerate(rows))


def test_ngram_join(docs, nothing, spark):
    got = Counter(tuple(r) for r in ngram_join.near_duplicates(docs).select("doc_id", "n_shingles", "component_id").collect())
    assert got == components_by_force(ROWS)
    kept = ngram_join.one_of_each(docs).select("doc_id", "text").collect()
    assert Counter(d for d, *_ in kept) == Counter({1: 1, 2: 1, 3: 1, 4: 1, 5: 2, 6: 1, 9: 1, 11: 1, 12: 1, 13: 1, 14: 1})
    assert ngram_join.one_of_each(nothing).count() == 0
    assert ngram_join.near_duplicates(nothing).count() == 0


def test_ngram_join_of_longer_texts(spark):
    """At the default constants: sets of several fragments, pairs on both sides of the threshold."""
    rng = np.random.default_rng(11)
    rows = []
    for k in range(30):
        w = words(int(rng.integers(100, 1500)), k + 50).split()
        for c in range(6):
            own = list(w)
            for i in rng.integers(0, len(w), int(len(w) * 0.012 * c)):
                own[i] = f"new{rng.integers(0, 10**6)}"
            rows.append((10 * k + c, " ".join(own)))
    got = Counter(tuple(r) for r in ngram_join.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(5)).collect())
    assert got == components_by_force(rows)


def test_fragments_are_cut_at_nested_pivots_of_one_order():
    rng = np.random.default_rng(2)
    order = ngram_join.Order(rng.integers(0, 300, ngram_join.COUNTERS).astype(np.uint16))
    codes = rng.integers(0, 2**63, 5000, dtype=np.uint64) * np.uint64(2)
    fine, coarse = order.fragment(codes, 6), order.fragment(codes, 3)
    assert (fine >> 3 == coarse).all() and len(set(fine.tolist())) > 50
    by = np.lexsort((codes, order.level(codes)))
    assert (np.diff(fine[by]) >= 0).all()  # fragments are ranges of the order


def test_ngram_join_of_a_large_group(spark, monkeypatch):
    rng = np.random.default_rng(1)
    rows = []
    for k in range(60):
        w = BASE.split()
        for i in rng.integers(0, len(w), rng.integers(0, 4)):
            w[i] = f"new{rng.integers(0, 30)}"
        rows.append((k, " ".join(w)))
    rows += [(100 + k, words(30, k)) for k in range(20)]
    monkeypatch.setattr(ngram_join, "LONG", 3)
    got = Counter(tuple(r) for r in ngram_join.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == components_by_force(rows)


def test_url_filter(spark):
    urls = [(1, "http://a.example.com/en/x?q"), (2, "HTTPS://WWW.EXAMPLE.COM/en/"), (3, "http://x.net/es/1"), (4, "http://net/fr/"), (5, None), (6, "no url"), (7, "http://notexample.com/en/"), (8, "http://a.org/en/"), (9, "http://example.com"), (9, "http://example.com")]
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge_urls(spark.createDataFrame(urls, "page_id long, url string")).collect()}
    assert got == {
        1: ("a.example.com", "/en/x", "example.com/en/", "block"), 2: ("www.example.com", "/en/", "www.example.com/en/", "allow"), 3: ("x.net", "/es/1", "net/es/", "block"), 4: ("net", "/fr/", "net/fr/", "block"),
        5: ("", "", None, "allow"), 6: ("", "", None, "allow"), 7: ("notexample.com", "/en/", "com/", "allow"), 8: ("a.org", "/en/", None, "allow"), 9: ("example.com", "", None, "allow"),
    }


def test_url_filter_edges(spark):
    """Very long urls, a clashing column, repeated rows, an empty table."""
    long = "http://x.net/es/" + "a" * 200_000
    pages = spark.createDataFrame([(1, long, "h"), (1, long, "h"), (None, None, "h")], "page_id long, url string, host string")
    got = [(r["page_id"], r["host"], len(r["path"]), r["rule"], r["verdict"]) for r in url_filter.judge_urls(pages).collect()]
    assert Counter(got) == Counter([(1, "x.net", 200_004, "net/es/", "block")] * 2 + [(None, "", 0, None, "allow")])
    assert url_filter.judge_urls(pages.where("false")).count() == 0


def test_cascade_is_exact_at_a_poor_rate(spark):
    urls = spark.createDataFrame([(f"http://h{i}.net/p{i % 7}/",) for i in range(400)], "url string")
    listed = {(f"h{i}.net", f"/p{i % 7}/") for i in range(0, 400, 9)}
    cascade = url_filter.build_cascade(urls, listed, rate=0.4)
    assert len(cascade.levels) > 1
    assert all(((f"h{i}.net", f"/p{i % 7}/") in cascade) == (i % 9 == 0) for i in range(400))


def test_quality(spark, docs):
    rows = [(i, " ".join(("good" if i % 2 else "bad") + f" thing{(i * j) % 50}" for j in range(20)), i % 2) for i in range(200)]
    table = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, q, 0) for i, _, q in rows], "doc_id long, quality int, toxic int")
    out = quality.classify(table, labels).collect()
    held = [r for r in out if r["held_out"]]
    assert held and all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in out)
    assert all(r["predicted"] == r["doc_id"] % 2 for r in held)
    odd = quality.classify(docs, labels).collect()
    assert len(odd) == len(ROWS) and all(0 <= r["score"] <= 1 for r in odd)
    assert quality.classify(docs, labels.where("false")).where("predicted = 1").count() == len(ROWS)
    assert quality.classify(table.where("false"), labels).count() == 0


def test_packing(docs, nothing):
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(vocabulary())
    rows = packing.packed(docs, vocabulary(), 64).collect()
    want = Counter()
    for doc, text, *_ in ROWS:
        ids = [*model.encode(text or "", add_special_tokens=False).ids, 1]
        for k in range(0, len(ids), 64):
            want[doc, k // 64, k, len(ids[k : k + 64]), zlib.crc32(np.asarray(ids[k : k + 64], "<u4").tobytes())] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
    bins = defaultdict(list)
    for r in rows:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for own in bins.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 64
    # one by one: the tightest open bin, longest first
    room = []
    for length in sorted((r["length"] for r in rows), reverse=True):
        fit = [k for k in range(len(room)) if room[k] >= length]
        if fit:
            room[min(fit, key=lambda k: room[k])] -= length
        else:
            room.append(64 - length)
    assert len(bins) == len(room)
    assert packing.packed(nothing, vocabulary()).count() == 0


def test_lm_score(spark):
    rng = np.random.default_rng(5)
    vocab = [f"tok{int(x)}" for x in rng.integers(0, 500, 200)]
    texts = [" ".join(vocab[min(int(z), 199)] for z in rng.zipf(1.5, 80)) + "." for _ in range(150)] + [None, "", "ÄÖ ß\n\nx  y"]
    got = {r["doc_id"]: r for r in lm_score.score_texts(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    train = Counter()
    tokens = {i: [*(w.decode() for w in (t or "").encode().lower().split()), "<end>"] for i, t in enumerate(texts)}
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in tokens}
    for i, own in tokens.items():
        if not held[i]:
            train.update(own)
    n, v = sum(train.values()), len(train)
    for i, own in tokens.items():
        r = got[i]
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held[i], len(own), sum(train[t] > 0 for t in own), n)
        assert r["base_score"] == pytest.approx(sum(np.log10((train[t] + 1) / (n + v + 1)) for t in own))
        assert r["score"] < 0
    test = [i for i in got if held[i] and texts[i]]
    assert sum(got[i]["score"] for i in test) > sum(got[i]["base_score"] for i in test)


def test_lm_edges(spark, docs, nothing):
    """Null ids, repeated rows, empty and long texts, long words, extra columns; an empty table."""
    got = lm_score.score_texts(docs).collect()
    assert Counter((r["doc_id"], r["n_tokens"]) for r in got) == Counter((d, len((t or "").split()) + 1) for d, t, *_ in ROWS)
    assert all(r["score"] < 0 and r["bits_per_byte"] > 0 for r in got)
    twice = [r for r in got if r["doc_id"] == 14]
    assert twice[0] == twice[1]
    assert lm_score.score_texts(nothing).count() == 0


def test_lm_sees_the_order_of_words(spark):
    """Known phrases score better than the same words in another order, though no word is new."""
    rng = np.random.default_rng(4)
    phrases = ["the old house stands by a quiet river", "we saw three small boats leave on monday", "nobody knows when rain will come again"]
    texts = [" ".join(phrases[int(k)] for k in rng.integers(0, 3, 12)) for _ in range(200)]
    first = next(i for i in range(1000, 2000) if zlib.crc32(str(i).encode()) % 7 == 2)
    other = next(i for i in range(first + 1, 2000) if zlib.crc32(str(i).encode()) % 7 == 2)
    right = " ".join(phrases * 4)
    mixed = " ".join(rng.permutation(right.split()))
    got = {r["doc_id"]: r for r in lm_score.score_texts(spark.createDataFrame([*enumerate(texts), (first, right), (other, mixed)], "doc_id long, text string")).collect()}
    assert got[first]["base_score"] == pytest.approx(got[other]["base_score"])
    assert got[first]["score"] > 0.5 * got[other]["score"] > got[other]["score"]


@pytest.mark.parametrize("by_heart", [1 << 14, 10])
def test_lm_sees_which_word_of_a_class_follows(spark, monkeypatch, by_heart):
    """All bits of a word are predicted in context, whether it is known by heart or not: words of one class are told apart by
    the word before them, and tell apart those that follow."""
    monkeypatch.setattr(lm_score, "CLASSES", 2)
    monkeypatch.setattr(lm_score, "WORDS", by_heart)
    rng = np.random.default_rng(6)
    pair = [(f"{i}left", f"{i}right") for i in range(100)]
    said = lambda pairs: " ".join(w for p in pairs for w in p)
    texts = [said(pair[int(k)] for k in rng.integers(0, 100, 60)) for _ in range(200)]
    first, other = [i for i in range(1000, 2000) if zlib.crc32(str(i).encode()) % 7 == 2][:2]
    crossed = [(a, pair[i - 1][1]) for i, (a, _) in enumerate(pair)]
    got = {r["doc_id"]: r for r in lm_score.score_texts(spark.createDataFrame([*enumerate(texts), (first, said(pair)), (other, said(crossed))], "doc_id long, text string")).collect()}
    assert got[first]["base_score"] == pytest.approx(got[other]["base_score"])
    assert got[first]["score"] > 0.75 * got[other]["score"]


def test_lm_chances_of_all_words_add_up():
    """Of words by heart, of others by the bits of their hashes, and of new ones."""
    rng = np.random.default_rng(8)
    words = [bytes(rng.integers(97, 123, 5).astype(np.uint8)) for _ in range(300)]
    counts, hashes = np.asarray([50] * 40 + [1, 2, 3, 4] * 65), rng.integers(0, 1 << lm_score.HASH, 300)
    classes = lm_score.Classes(words[:40], [50] * 40)
    of = np.asarray([classes.of(w) for w in words])
    leaves = np.zeros((classes.n, 1 << lm_score.DEEP, lm_score.LEAST + 2))
    for c, n, h in zip(of[40:], counts[40:], hashes[40:] >> lm_score.HASH - lm_score.DEEP, strict=True):
        leaves[c, h, [0, n, -1][: 3 if n <= lm_score.LEAST else 1]] += [n, 1, 1][: 3 if n <= lm_score.LEAST else 1]
        leaves[c, h, -1] += n > lm_score.LEAST
    often = np.asarray([[((of == c) & (counts == n)).sum() for n in range(lm_score.LEAST + 1)] for c in range(classes.n)], float)
    shares = lm_score.Shares.of(np.bincount(of, counts, classes.n), often)
    classes.coded(np.append(np.bincount(of, counts, classes.n), 30), counts[:40], leaves[:, :, 0].sum(1), leaves[:, :, -1].sum(1))
    together = lm_score.weighed_together(classes, shares, leaves)
    symbols, heart = classes.symbols(words), len(classes.ids)
    codes = hashes[symbols >= heart] | 1 << lm_score.HASH
    ids = lm_score.whole(symbols, codes, heart, classes.end)
    model = lm_score.word_mixer()
    for _ in range(30):
        drawn = [*ids[rng.integers(0, 300, 600)], classes.end]
        for piece in lm_score.cut(classes, [np.asarray(drawn)]):
            for *_, slots, context, bit in lm_score.word_events(classes, piece):
                model.learn(slots, context, bit)
    alone = lm_score.scored(classes, model, [ids[:2]])[0]
    chance = 10 ** (lm_score.scored(classes, model, [np.append(ids[:2], x) for x in [*ids, classes.end]]) - alone)
    rest = np.where(symbols >= heart, together[of, hashes >> lm_score.HASH - classes.depth[of]], 0.0)
    chance[:300] *= 10 ** shares.beside(of, counts, np.zeros(300), rest)
    new = lm_score.scored(classes, model, [np.append(ids[:2], heart + c) for c in range(classes.n)]) - alone
    used = np.asarray([leaves[c].any() for c in range(classes.n)])
    total = chance.sum() + (10**new * shares.unseen / shares.total).sum()
    assert classes.depth.max() >= 2 and used.any() and 0.8 < total <= 1.001  # less what goes to bits of hashes that no word has


def test_lm_long_texts_go_on_where_a_part_ends(monkeypatch):
    words = [f"w{i % 50}" for i in range(5000)]
    classes = lm_score.Classes([f"w{i}".encode() for i in range(50)], [100] * 50).coded(np.full(1000, 1.0))
    whole = [*lm_score.pieces(classes, [" ".join(words)])]
    monkeypatch.setattr(lm_score, "PIECE", 1000)
    parts = [*lm_score.pieces(classes, [" ".join(words)])]
    assert len(whole) == 1 and len(parts) > 5
    assert (np.concatenate([p.ids for p in parts]) == whole[0].ids).all()
    joined = lambda ps: [np.concatenate([e[3][c] for p in ps for e in lm_score.word_events(classes, p)]) for c in range(4)]
    assert all((a == b).all() for a, b in zip(joined(parts), joined(whole), strict=True))


def test_lm_texts_are_split_once(spark, monkeypatch):
    """A text's words become numbers once; what is learnt and scored afterwards are rows of symbols, block by block."""
    import zstandard

    texts = ["B a  a\nc", None, "", "x " * 40 + "Ä", "a b", "c c d\x0b"] * 3
    ids = [*range(len(texts))]
    seen: list[bytes] = []
    monkeypatch.setattr(lm_score, "BLOCK_BYTES", 100)
    monkeypatch.setattr(lm_score, "split_words", lambda parts: seen.extend(parts) or split_words(parts))
    made = [*lm_score.numbered(((ids[k : k + 3], texts[k : k + 3]) for k in range(0, len(ids), 3)), 7, 2, 5)]
    assert seen == [(t or "").encode() for t in texts]
    tokens = [(t or "").encode().lower().split() for t in texts]
    trained = [zlib.crc32(str(i).encode()) % 7 != 2 for i in ids]
    counts = Counter(w for own, t in zip(tokens, trained, strict=True) for w in own if t)
    dictionaries = {block: (words[:-2], n) for block, words, n in (m for m in made if len(m) == 3)}
    assert len(dictionaries) > 2
    found = Counter()
    for words, n in dictionaries.values():
        found.update(dict(zip(words, n.tolist(), strict=False)))
    assert +found == counts
    classes = lm_score.Classes([w for w, _ in counts.most_common(3)], [c for _, c in counts.most_common(3)]).coded(np.full(1000, 1.0))
    want = np.split(next(lm_score.pieces(classes, texts)).ids, np.cumsum([len(own) + 1 for own in tokens])[:-1])
    for block, docs, size, flat in (m for m in made if len(m) == 4):
        words, c = dictionaries[block][0], np.asarray([counts[w] for w in dictionaries[block][0]], np.int64)
        planes = zstandard.compress(flat.astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes())
        own = {"docs": [docs], "bytes": [size.tolist()], "ids": [planes]}
        k = np.arange(len(words), 0, -1)  # in any order
        got = lm_score.placed(own, k, classes.symbols(words)[::-1], c[::-1], np.full(len(words), -0.5), (classes.end, 4), 0.0)
        for d, n, known, base, within, size, symbols in zip(*got, strict=True):
            assert np.frombuffer(symbols, "<u2").tolist() == want[d].tolist()
            assert (n, known, size) == (len(tokens[d]) + 1, sum(counts[w] > 0 for w in tokens[d]) + 1, sum(len(w) + 1 for w in tokens[d]) + 1)
            assert base == pytest.approx(sum(np.log10(counts[w] + 1) for w in tokens[d]) + np.log10(5)) and within == pytest.approx(-0.5 * len(tokens[d]))
    scored = lm_score.score_texts(spark.createDataFrame([*zip(ids, texts, strict=True)], "doc_id long, text string"))
    assert "CoGroups" not in scored._jdf.queryExecution().toString()  # no text is met by its words again


def test_lm_bits_of_a_code_lie_together():
    """The bits of a byte in a context meet two lines of 16 slots, and no two nodes of it one slot."""
    for *_, slots, node, _ in lm_score.byte_events([bytes([b, 255 - b]) for b in range(33, 120)]):
        for own in slots:
            assert all(len(set((own[k : k + 8] >> 4).tolist())) <= 2 for k in range(0, len(own), 8))
        first = np.arange(len(node)) // 8 % 3 == 0  # bits of first bytes: one context of no byte before
        assert len(set(slots[1][first].tolist())) == len(set(node[first].tolist()))


def test_lm_chances_add_up():
    """Of all next bytes, and of all classes of a next word, after some learning."""
    rng = np.random.default_rng(3)
    words = [bytes(rng.integers(97, 105, int(n)).astype(np.uint8)) for n in rng.integers(1, 6, 3000)]
    mixer = lm_score.byte_mixer()
    for *_, slots, context, bit in lm_score.byte_events(words):
        mixer.learn(slots, context, bit)
    before = sum(10 ** lm_score.spelled(mixer, [b"ab" + bytes([b]) + bytes([c])])[0] for b in [97] for c in [98])
    assert 0 < before < 1
    top = Counter(words).most_common(200)
    classes = lm_score.Classes([w for w, _ in top], [c for _, c in top]).coded(np.append(np.full(len(lm_score.Classes([w for w, _ in top], [c for _, c in top]).cuts), 5.0), 10))
    model = lm_score.word_mixer()
    for _ in range(3):
        for piece in lm_score.pieces(classes, [" ".join(w.decode() for w in words)]):
            for *_, slots, context, bit in lm_score.word_events(classes, piece):
                model.learn(slots, context, bit)
    total = 0.0
    for k in range(classes.n + 1):  # each class, then the end, behind the same two words
        ids = np.asarray([0, 1, len(classes.ids) + k])
        piece = lm_score.Piece(ids, np.zeros(3, np.int64), (classes.start,) * 3, np.arange(3), [], np.arange(0))
        for _, _, owner, slots, context, bit in lm_score.word_events(classes, piece):
            total += float(np.exp(model.score(slots, context, bit)[owner == 2].astype(float).sum()))
    assert total == pytest.approx(1, abs=1e-3)


def test_lm_shares_of_a_class_add_up():
    often = np.asarray([[0, 40, 10, 5], [0, 3, 0, 0]], float)[:, : lm_score.LEAST + 1]
    counts = np.asarray([40 + 20 + 15 + 100, 3.0])
    shares = lm_score.Shares.of(counts, often)
    for k in range(2):
        known = [c for c in range(1, lm_score.LEAST + 1) for _ in range(int(often[k, c]))] + [100] * (k == 0)
        seen = (10 ** shares.chance(np.full(len(known), k), np.asarray(known), -np.inf)).sum()
        assert seen + shares.unseen[k] / shares.total[k] == pytest.approx(1)


PAGE = """<!DOCTYPE html><html><head><title>t</title><script>var a="</p>";</script></head><body><nav><a href="/x">menu</a></nav><div class="ad">buy</div>
<article><h1>Head &amp; line</h1><p>One  two<br>three <b>four</p><p>five<ul><li>six<li>seven</ul><div class="comments"><p>me too</p></div></article><footer>&copy; me</footer></body></html>"""


def test_html(spark):
    pages = [(k, f"http://h.org/{k}", PAGE.replace("five", f"five{k}")) for k in range(6)] + [(10, None, None), (11, "http://x.org/", "plain &lt;b&gt; text"), (12, "http://y.org/", "<div><p>" + "long words here " * 20 + "</p></div><form>no</form>")]
    got = {r["page_id"]: r for r in html_extract.extract(spark.createDataFrame(pages, "page_id long, url string, html string")).collect()}
    assert got[3]["text"] == "Head & line\nOne two three four\nfive3\nsix\nseven"
    assert got[10]["text"] == "" and got[11]["text"] == "plain <b> text" and got[12]["text"] == ("long words here " * 20).strip()
    assert all(r["n_chars"] == len(r["text"]) for r in got.values())


def extracted(spark, pages):
    return {r["page_id"]: r["text"] for r in html_extract.extract(spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("text", F.lit(1))).collect()}


def test_alignment_decides_what_is_template(spark):
    """A text that all of a host's pages have in one place is the template's, however long it is; a host of copies of one
    page has no template."""
    long = "the same long start of a paragraph " * 20
    page = "<body><article><h1>Title {0}</h1><div>Share this story</div><p>" + long + "and its own end {0}</p><p>more of {0}</p></article></body>"
    pages = [(k, f"http://a.org/{k}", page.format(k)) for k in range(5)] + [(10 + k, f"http://b.org/{k}", page.format(7)) for k in range(5)]
    got = extracted(spark, pages)
    assert got[3] == f"Title 3\n{long}and its own end 3\nmore of 3"
    assert got[12] == f"Title 7\nShare this story\n{long}and its own end 7\nmore of 7"


def test_hosts_without_article(spark):
    story = "a story is told here in many plain words"
    reply = "<div><b>Reader {0}</b><span>on monday</span><div>what a long reply this is, longer than the story itself, and on it goes {0}</div></div>"
    page = "<body><div class='top'><a href='/'>Home</a></div><div class='x'>Our site</div><div class='y'><h2>Head {0}</h2><p>" + story + " {0}</p><p>second {0}</p></div><div class='z'>" + "".join(reply.replace("{0}", f"{{0}}{c}") for c in "abc") + "</div></body>"
    got = extracted(spark, [(k, f"http://c.org/{k}", page.format(k)) for k in range(4)])
    assert got[2] == f"Head 2\n{story} 2\nsecond 2"
    alone = extracted(spark, [(1, "http://d.org/1", "<div><p>" + story + " and so on until it ends</p></div><div>" + reply.format(1) * 2 + "</div>")])
    assert alone[1] == story + " and so on until it ends"


def test_html_edges(spark):
    deep = "<div>" * 1500 + "the deepest words" + "</div>" * 1500
    wide = "".join(f"<p class='c{chr(97 + k % 7)}'>part {k}</p><div>between {k}</div>" for k in range(900))
    pages = [(1, "http://e.org/1", f"<article>{deep}</article>"), (2, "http://e.org/2", f"<article>{wide}</article>"), (3, "http://e.org/3", f"<article>{wide}x</article>"), (4, "http://e.org/4", ""), (4, "http://e.org/4", ""), (None, None, None)]
    got = html_extract.extract(spark.createDataFrame(pages, "page_id long, url string, html string")).collect()
    by = {r["page_id"]: r["text"] for r in got}
    assert len(got) == 6 and by[1] == "the deepest words" and by[2].count("\n") == 1799 and by[2].startswith("part 0\nbetween 0\npart 1") and by[4] == "" == by[None]
    assert html_extract.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_wrappers_too_large_to_send(spark, monkeypatch):
    pages = spark.createDataFrame([(k, f"http://H{k % 3}.org/{k}" if k else None, PAGE.replace("five", f"five{k}")) for k in range(30)], "page_id long, url string, html string")
    sent = sorted(map(tuple, html_extract.extract(pages).collect()))
    monkeypatch.setattr(html_extract, "MOST_SENT", 0)
    assert sorted(map(tuple, html_extract.extract(pages).collect())) == sent


def test_wrappers_have_optional_and_repeated_groups():
    a = html_extract.wrapper_of(html_extract.parse("<body><ul><li>a</li><li>b</li></ul><p>x</p></body>"))
    b = html_extract.wrapper_of(html_extract.parse("<body><ul><li>c</li></ul></body>"))
    w = html_extract.merged(a, b)
    body = w[6][0]
    assert [html_extract.key(x) for x in body[6]] == ["ul", "p"] and body[6][1][2] == 1 and body[2] == 2
    assert [html_extract.key(x) for x in body[6][0][6]] == ["+li"]


def test_fingerprints(docs, nothing):
    rows = fingerprint.fingerprints(docs).collect()
    order = sorted(((d, t or "") for d, t, *_ in ROWS), key=lambda x: (x[0] is None, -(x[0] or 0)))
    by_text = defaultdict(set)
    for r in rows:
        by_text[r["n_chars"], r["doc_id"]].add(r["fingerprint"])
    assert len(rows) == len(ROWS)
    ids = [d for d, _ in order]
    for k, (doc, text) in enumerate(order):
        if doc is None or ids.count(doc) > 1:
            continue
        nxt = order[(k + 1) % len(order)][1]
        half = len(text) // 2
        edited = text[: len(text) - half] + nxt[:half]
        r = next(x for x in rows if x["doc_id"] == doc)
        assert r["n_chars"] == len(text) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1
        true = lambda t: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := t.split()) else set()
        a, b = true(text), true(edited)
        exact = len(a & b) / len(a | b) if a | b else 1.0
        assert abs(r["near_edited"] - exact) <= (1e-9 if len(a | b) <= 128 else 0.15)
    assert fingerprint.fingerprints(nothing).count() == 0
