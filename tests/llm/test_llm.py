"""Operators on small fixtures against brute force, with nulls, empty tables, ties, repeats and long texts."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from privnn.llm import chat_format, decontamination, embedding_dedup, golay, packing, quality_classifier, sharding, simhash_dedup, sketch, substring_dedup, suffix_dedup, url_filter
from privnn.llm.common import components, forest, trim_driver

DOCS = "doc_id long, text string"


def words(rng, n, vocabulary=4000):
    return [f"w{rng.randrange(vocabulary)}é" for _ in range(n)]


@pytest.fixture(scope="module")
def corpus():
    """Copies, shared passages, self-repeats, junk white space, empties, nulls, a long text."""
    rng = random.Random(1)
    shared = [" ".join(words(rng, 60)) for _ in range(3)]
    out = [(i, " ".join(words(rng, rng.randrange(1, 80)))) for i in range(0, 60)]
    out += [(100 + i, " ".join(words(rng, 15)) + " " + shared[i % 3] + "\n\t " + " ".join(words(rng, 9))) for i in range(12)]
    out += [(200 + i, out[7][1] + " tail") for i in range(4)] + [(300, shared[0] + " " + shared[0]), (301, ""), (302, None), (303, " \n "), (304, "ab" * 300), (305, "x y " * 200)]
    out += [(310, " ".join(words(rng, 3000)) + " " + shared[1])]
    rng.shuffle(out)
    return out


def brute_removed(texts, items, width):
    """texts: sorted (id, sequence of hashable items); flags of items covered by windows that start earlier."""
    first, flags = {}, {}
    for i, seq in texts:
        gone = np.zeros(len(seq) + 1, int)
        for p in range(len(seq) - width + 1):
            key = tuple(seq[p : p + width]) if not isinstance(seq, bytes) else seq[p : p + width]
            if key in first:
                gone[p : p + width] = 1
            first.setdefault(key, (i, p))
        flags[i] = gone[: len(seq)]
    return flags


def test_substrings(spark, corpus):
    texts = sorted((i, (t or "").encode().split()) for i, t in corpus)
    flags = brute_removed(texts, None, 20)
    got = {r["doc_id"]: r for r in substring_dedup.dedup_substrings(spark.createDataFrame(corpus, DOCS)).collect()}
    for i, w in texts:
        kept = b" ".join(x for x, g in zip(w, flags[i]) if not g).decode()
        assert (got[i]["text"], got[i]["n_words"], got[i]["n_removed"]) == (kept, len(w), int(flags[i].sum()))
    assert len(got) == len(corpus)


def test_suffixes(spark, corpus):
    texts = sorted((i, (t or "").encode()) for i, t in corpus)
    flags = brute_removed(texts, None, 100)
    got = {r["doc_id"]: r for r in suffix_dedup.dedup_suffixes(spark.createDataFrame(corpus, DOCS)).collect()}
    for i, b in texts:
        g = flags[i]
        spans = int((np.diff(np.concatenate([[0], g])) == 1).sum())
        kept = bytes(x for x, y in zip(b, g) if not y)
        assert (bytes(got[i]["kept"]), got[i]["n_bytes"], got[i]["n_removed"], got[i]["n_spans"]) == (kept, len(b), int(g.sum()), spans)


@pytest.mark.parametrize("width", [8, 13, 14, 29])
def test_interval_expansion(width):
    rng = np.random.default_rng(width)
    for n in (16, 150, 400):
        t = rng.integers(1, 4, n)
        t[rng.integers(0, n, 5)] = 0
        order, group = suffix_dedup.equal_strings(t.astype(np.int64), width)
        strings = [tuple(t[(i + np.arange(width)) % n]) for i in order]
        assert sorted(order) == list(range(n))
        assert all((a == b) == (x == y) for a, b, x, y in zip(strings, strings[1:], group, group[1:]))


def test_repeated_rows_and_null_ids(spark):
    long = " ".join(f"t{i}" for i in range(60))
    df = spark.createDataFrame([(5, long, "a"), (5, long, "a"), (None, long, None), (None, None, None), (6, long, "b")], DOCS + ", n_words string").withColumn("kept", F.lit(1))
    got = {(r["doc_id"], r["n_removed"]) for r in substring_dedup.dedup_substrings(df).collect()}
    assert got == {(None, 0), (5, 60), (6, 60)}  # the null id comes first
    got = suffix_dedup.dedup_suffixes(df).collect()
    assert len(got) == 5 and {r["n_removed"] for r in got if r["doc_id"]} == {len(long)}


def test_empty_tables(spark):
    docs = spark.createDataFrame([], DOCS)
    assert substring_dedup.dedup_substrings(docs).count() == 0
    assert suffix_dedup.dedup_suffixes(docs).count() == 0
    assert simhash_dedup.simhash_components(docs).count() == 0
    assert simhash_dedup.near_duplicate_components(docs).count() == 0
    assert packing.pack_documents(docs, packing.default_vocabulary()).count() == 0
    assert embedding_dedup.embedding_links(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0
    assert url_filter.filter_urls(spark.createDataFrame([], "page_id long, url string")).count() == 0
    assert chat_format.read_back(chat_format.format_windows(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))).count() == 0
    assert sharding.place(docs, "doc_id", ["a", "b"], 11).count() == 0
    assert decontamination.contaminated(docs, spark.createDataFrame([], "item_id long, text string")).count() == 0
    model = quality_classifier.fit(docs, spark.createDataFrame([], "doc_id long, quality int"))
    assert quality_classifier.score(docs, model).count() == 0


def test_sketch_loses_nothing():
    cells = np.unique(np.random.default_rng(0).integers(0, 1 << 16, 3000))
    assert np.array_equal(sketch.decode(sketch.encode(cells)), cells)
    for few in ([0, 255, 256, 100_000], [0], [7], [], [5, 90_000_000, 90_000_001], list(range(0, 500_000, 777))):
        assert np.array_equal(sketch.decode(sketch.encode(np.array(few, np.int64))), few)


def test_golay_is_perfect_and_keys_meet():
    rng = random.Random(3)
    for _ in range(200):
        word = rng.randrange(1 << 23)
        code = golay.decode(np.array([word]))[0]
        for flips in ([], [3], [3, 9], [0, 11, 22]):
            base = (code << 11) | golay.syndrome(np.array([code << 11]))[0]
            noisy = int(base)
            for f in flips:
                noisy ^= 1 << f
            assert golay.decode(np.array([noisy]))[0] == code
    keys, counts = golay.segment_keys(16)
    for _ in range(500):
        v = rng.randrange(1 << 16)
        w = v ^ (1 << rng.randrange(16)) ^ (1 << rng.randrange(16))
        assert set(keys[v, : counts[v]]) & set(keys[w, : counts[w]])


def test_simhash_components(spark, corpus, monkeypatch):
    rows = corpus + [(400 + i, corpus[3][1]) for i in range(5)] + [(None, "a b")]
    prints = {}
    for i, t in corpus + rows[len(corpus) : -1]:
        found = [bytes(x) for x in simhash_dedup.shingles((t or "").encode(), 4)]
        h = [xxhash.xxh64_intdigest(x, 42) for x in found]
        prints[i] = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    ids = sorted(prints)
    label = {i: i for i in ids}
    for _ in ids:
        new = {i: min(label[j] for j in ids if (prints[i] ^ prints[j]).bit_count() <= 4) for i in ids}
        if new == label:
            break
        label = new
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash_dedup.simhash_components(spark.createDataFrame(rows, DOCS)).collect()}
    assert got.pop(None)[1] is None
    assert got == {i: (f"{prints[i]:016x}", label[i]) for i in ids}


def test_close_pairs_in_crowds(monkeypatch):
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 63, 1).astype(np.uint64)
    f = np.unique(base ^ (np.uint64(1) << rng.integers(0, 64, 300).astype(np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 300).astype(np.uint64)))
    want = {(i, j) for i in range(len(f)) for j in range(i + 1, len(f)) if int(f[i] ^ f[j]).bit_count() <= 4}
    for dense in (10, 10_000):
        monkeypatch.setattr(simhash_dedup, "DENSE", dense)
        got = set()
        for x, y in simhash_dedup.close_pairs(np.zeros(len(f), np.int64), f, 4):
            got |= {(min(a, b), max(a, b)) for a, b in zip(x.tolist(), y.tolist())}
        assert got == want


def test_keys_meet_up_to_five_bits():
    rng = random.Random(11)
    for n in range(6):
        for _ in range(60):
            f = rng.getrandbits(64)
            g = f ^ sum(1 << b for b in rng.sample(range(64), n))
            keys = [set() for _ in range(2)]
            for row, key in simhash_dedup.keys_of(np.array([f, g], np.uint64)):
                for i in range(2):
                    keys[i] |= set(key[row == i].tolist())
            assert keys[0] & keys[1]


def test_words_of_a_repetitive_alphabet(spark):
    """Words, and stretches of bytes, that a polynomial hash modulo a power of two takes for one."""
    thue = "".join("ab"[i.bit_count() & 1] for i in range(2048))
    other = thue.translate(str.maketrans("ab", "ba"))
    tail = " ".join(f"w{i}" for i in range(19))
    got = {r["doc_id"]: r["n_removed"] for r in substring_dedup.dedup_substrings(spark.createDataFrame([(1, f"{thue} {tail}"), (2, f"{other} {tail}"), (3, f"{other} {tail}")], DOCS)).collect()}
    assert got == {1: 0, 2: 0, 3: 20}
    rows = [(1, thue[:1200]), (2, other[:1200]), (3, other[:1200])]
    flags = brute_removed([(i, t.encode()) for i, t in rows], None, 1100)
    got = {r["doc_id"]: r["n_removed"] for r in suffix_dedup.dedup_suffixes(spark.createDataFrame(rows, DOCS), width=1100).collect()}
    assert got == {i: int(f.sum()) for i, f in flags.items()}


@pytest.mark.parametrize("width", [1, 2, 3, 7, 20])
def test_window_hashes(width):
    rng = random.Random(width)
    docs = [" ".join("".join(rng.choice("abé") for _ in range(rng.choice([1, 2, 70, 130]))) for _ in range(rng.randrange(0, 40))).encode() for _ in range(40)]
    docs.append(docs[3] + b"  " + docs[5])
    row, pos, h, g = substring_dedup.windows(np.frombuffer(b"".join(docs), np.uint8), np.cumsum([0, *map(len, docs)]), width)
    seen = {}
    for r, p, x, y in zip(row.tolist(), pos.tolist(), h.tolist(), g.tolist()):
        assert seen.setdefault(tuple(docs[r].split()[p : p + width]), (x, y)) == (x, y)
    assert len(set(seen.values())) == len(seen) and len(row) == sum(max(0, len(d.split()) - width + 1) for d in docs)


def test_components(spark):
    rng = random.Random(4)
    edges = [(i, i + 1) for i in range(0, 300)] + [(1000, 1000 + i) for i in range(1, 200)] + [(rng.randrange(2000, 2400), rng.randrange(2000, 2400)) for _ in range(300)]
    v, r = forest(np.array([a for a, _ in edges]), np.array([b for _, b in edges]))
    want = {int(a): int(b) for a, b in zip(v, r) if a != b}
    got = {x["v"]: x["component"] for x in components(spark.createDataFrame(edges, "v long, r long").repartition(7)).collect()}
    assert {k: c for k, c in got.items() if k != c} == want


def test_near_duplicates(spark):
    rng = random.Random(6)
    docs = []
    for g in range(12):
        base = words(rng, 120)
        for c in range(4):
            w = list(base)
            for _ in range(c):
                w[rng.randrange(len(w))] = "edit"
            docs.append((g * 10 + c, " ".join(w)))
    docs += [(900, ""), (901, None), (902, "")]
    sets = {i: {bytes(s) for s in simhash_dedup.shingles((t or "").encode(), 5)} for i, t in docs}
    label = {i: i for i in sets}
    for _ in range(6):
        label = {i: min(label[j] for j in sets if (not sets[i] and not sets[j]) or (sets[i] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]))) for i in sets}
    got = {r["doc_id"]: r["component"] for r in simhash_dedup.near_duplicate_components(spark.createDataFrame(docs, DOCS)).collect()}
    assert sum(got[i] != label[i] for i in sets) <= 1


def _exact_groups(docs, similarity=0.8):
    sets = {i: {bytes(s) for s in simhash_dedup.shingles((t or "").encode(), 5)} for i, t in docs}
    edges = [(i, j) for i in sets for j in sets if i < j and (not sets[i] and not sets[j] or sets[i] and len(sets[i] & sets[j]) >= similarity * len(sets[i] | sets[j]) - 1e-9)]
    if not edges:
        return {i: i for i in sets}
    v, r = forest(*(np.array(x) for x in zip(*edges)))
    return {**{i: i for i in sets}, **dict(zip(v.tolist(), r.tolist()))}


def test_near_duplicates_at_the_threshold_and_with_repeats(spark):
    rng = random.Random(16)
    docs = []
    for g in range(40):
        base = words(rng, 100 + g)
        edited = list(base)
        for at in rng.sample(range(8, len(base) - 8), 2):
            edited[at] = "edit"
        docs += [(g * 10, " ".join(base)), (g * 10 + 1, " ".join(edited))]
        docs.append((g * 10 + 2, " ".join(base[: len(base) - rng.randrange(18, 24)])))
    page, line = " ".join(words(rng, 100)), " ".join(words(rng, 20))
    docs += [(1000, f"{page} {line}"), (1001, page + f" {line}" * 30), (1002, "A b"), (1003, "a  B"), (1004, " "), (1005, "\n"), (1006, None)]
    got = {r["doc_id"]: r["component"] for r in simhash_dedup.near_duplicate_components(spark.createDataFrame(docs, DOCS)).collect()}
    assert got == _exact_groups(docs) and got[1001] == 1000 and got[1003] == 1002


def test_near_duplicates_in_crowds(spark, monkeypatch):
    rng = random.Random(17)
    common = [words(rng, 40) for _ in range(6)]
    docs = []
    for i in range(90):  # passages in many mixtures: every key is shared by many, few pairs are similar
        text = [w for k in rng.sample(range(6), 4) for w in common[k]]
        for _ in range(rng.randrange(0, 4)):
            text[rng.randrange(len(text))] = "edit"
        docs.append((i, " ".join(text)))
    want = _exact_groups(docs)
    for crowd in (3, 20, 1000):
        monkeypatch.setattr(simhash_dedup, "CROWD", crowd)
        got = {r["doc_id"]: r["component"] for r in simhash_dedup.near_duplicate_components(spark.createDataFrame(docs, DOCS)).collect()}
        assert got == want


@pytest.mark.parametrize("capacity,top", [(64, 64), (2048, 2048), (50, 20)])
def test_plan_places_everything(capacity, top):
    rng = np.random.default_rng(capacity)
    lengths = rng.integers(1, top + 1, 4000)
    sizes, counts = np.unique(lengths, return_counts=True)
    plan, bins = packing.plan(sizes, counts, capacity)
    used, placed = np.zeros(bins, np.int64), Counter()
    spans = [[] for _ in range(bins)]
    for n, first, count, sequence, offset in plan.tolist():
        placed[n] += count
        for s in range(sequence, sequence + count):
            used[s] += n
            spans[s].append((offset, n))
    assert placed == dict(zip(sizes.tolist(), counts.tolist())) and used.max() <= capacity and used.min() > 0
    for s in spans:
        at = 0
        for offset, n in sorted(s):
            assert offset == at
            at += n
    assert bins <= 1.05 * np.ceil(lengths.sum() / capacity) + 1


def best_fit_decreasing(lengths, capacity):
    """Sequences that best fit decreasing needs, one item at a time."""
    room, used = [0] * (capacity + 1), 0
    for n in sorted(lengths, reverse=True):
        at = next((r for r in range(n, capacity + 1) if room[r]), None)
        if at is None:
            used, at = used + 1, capacity
        else:
            room[at] -= 1
        room[at - n] += 1
    return used


@pytest.mark.parametrize("low,high", [(1, 2048), (500, 1400), (600, 1000), (1, 600)])
def test_plan_needs_no_more_than_best_fit_decreasing(low, high):
    lengths = np.random.default_rng(low).integers(low, high + 1, 5000)
    assert packing.plan(*np.unique(lengths, return_counts=True), 2048)[1] <= best_fit_decreasing(lengths.tolist(), 2048)


def test_token_ids_of_odd_texts():
    from tokenizers import Tokenizer

    t, words_ = Tokenizer.from_file(packing.default_vocabulary()), packing.WordTokens(packing.default_vocabulary())
    rng, signs = random.Random(3), "abcXYZ 0123 .,;'<|>éÉñŒœ×÷İ\u0301 ß…日\n\t\x01"
    texts = ["It's 12,5 o'clock", "", "<|endoftext|> Hi<|ENDOFTEXT|>", "x\x00y \x01 z", "we'll they're", "½ ² ٣ ﬁn", "a." * 500, "A" * 3000, *("".join(rng.choice(signs) for _ in range(rng.randrange(1, 60))) for _ in range(1500))]
    ids, n = words_.batch(texts)
    for x, end, size in zip(texts, np.cumsum(n).tolist(), n.tolist()):
        assert ids[end - size : end].tolist() == [*t.encode(x, add_special_tokens=False).ids, 0]

def test_packing(spark, corpus):
    from tokenizers import Tokenizer

    rows = corpus + [(None, "hello world"), (7, "twice"), (7, "twice"), (8, "<|endoftext|> It's")]
    got = packing.pack_documents(spark.createDataFrame(rows, DOCS), packing.default_vocabulary(), capacity=256).collect()
    t = Tokenizer.from_file(packing.default_vocabulary())
    want = Counter()
    for i, text in rows:
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, 0], "<u4")
        for p, lo in enumerate(range(0, len(ids), 256)):
            want[i, p, lo, len(ids[lo : lo + 256]), zlib.crc32(ids[lo : lo + 256].tobytes())] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    by = {}
    for r in got:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for s in by.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 256


def test_embeddings(spark):
    rng = np.random.default_rng(5)
    centre = rng.standard_normal((20, 32))
    x = [(i, (centre[i % 20] + 0.2 * rng.standard_normal(32)).astype(np.float32).tolist()) for i in range(400)]
    x += [(1000, x[0][1]), (1001, x[0][1]), (1002, None), (1003, [0.0] * 32), (1004, [float("nan")] * 32), (1005, [1.0, None] + [0.0] * 30), (1006, [])]
    got = {r["vec_id"]: r for r in embedding_dedup.embedding_links(spark.createDataFrame(x, "vec_id long, embedding array<float>"), leaf=64).collect()}
    good = [(i, np.array(v, float)) for i, v in x if v and None not in v and np.isfinite(v).all() and any(v)]
    unit = np.array([v / np.linalg.norm(v) for _, v in good])
    links = (unit @ unit.T >= 0.9).sum(axis=1) - 1
    found = sum(got[i]["n_links"] for i, _ in good)
    assert found >= 0.9 * links.sum() and all(got[i]["n_links"] <= n for (i, _), n in zip(good, links))
    assert all(got[i]["n_links"] == 0 and got[i]["component_id"] == i and got[i]["kept"] for i in (1002, 1003, 1004, 1005, 1006))
    assert got[1000]["component_id"] == got[0]["component_id"] and len(got) == len(x)


@pytest.mark.parametrize("block", [16, 4096])
def test_embeddings_of_a_whole_table(spark, monkeypatch, block):
    """Recall over the given table and a dense cluster, in leaves whole and cut into blocks; no pair is counted twice."""
    monkeypatch.setattr(embedding_dedup, "BLOCK", block)
    rows = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet").select("vec_id", "embedding")
    rng = np.random.default_rng(9)
    centre = rng.standard_normal(64)
    dense = [(100_000 + i, (centre + 0.12 * rng.standard_normal(64)).astype(np.float32).tolist()) for i in range(150)]
    rows = rows.unionByName(spark.createDataFrame(dense, rows.schema))
    got = {r["vec_id"]: r["n_links"] for r in embedding_dedup.embedding_links(rows, leaf=32).collect()}
    good = [(r[0], np.array(r[1], float)) for r in rows.collect() if r[1] and None not in r[1] and np.isfinite(r[1]).all() and any(r[1])]
    unit = np.array([v / np.linalg.norm(v) for _, v in good])
    want = (unit @ unit.T >= 0.9).sum(axis=1) - 1
    assert sum(got[i] for i, _ in good) >= 0.9 * want.sum() > 0 and all(got[i] <= n for (i, _), n in zip(good, want))


def test_embeddings_of_many_lengths(spark):
    rng = np.random.default_rng(8)
    x = []
    for dim in range(2, 102):
        v = rng.standard_normal(dim)
        x += [(dim * 10, v.tolist()), (dim * 10 + 1, (1.001 * v + 1e-4).tolist())]
    got = embedding_dedup.embedding_links(spark.createDataFrame(x, "vec_id long, embedding array<double>")).collect()
    assert len(got) == 200 and all(r["n_links"] == 1 and r["component_id"] == r["vec_id"] // 10 * 10 for r in got)


def test_urls(spark):
    urls = ["http://A.example.ORG/en/1?x", "http://example.org/es/2", "https://b.com/fr/1", "https://b.com/de/", "https://b.com", "nope", None, "", "http://x.net/en/1", "http://org/y", "http://norg/y", "://h.org/", "http://e.example.org/es"]
    rows = {r["page_id"]: r for r in url_filter.filter_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumn("host", F.lit(3))).collect()}
    assert [rows[i]["rule"] for i in range(len(urls))] == ["example.org/en/1", "example.org/es/", "com/fr/", "com/de/", None, None, None, None, None, "org/", None, "org/", "org/"]
    assert rows[0]["host"] == "a.example.org" and rows[0]["path"] == "/en/1" and rows[4]["path"] == "" and rows[6]["host"] == ""
    assert all(r["verdict"] in ("allow", "block") for r in rows.values()) and rows[3]["verdict"] == "block"
    taught = [(i, f"http://{'good' if i % 2 else 'pills'}{i}.{'org/about' if i % 2 else 'com/de/buy-now'}/{i}") for i in range(400)] + [(1000 + i, f"http://{'good' if i % 2 else 'pills'}{i}.net/{'about' if i % 2 else 'buy-now'}/{i}") for i in range(40)]
    got = {r["page_id"]: r["verdict"] for r in url_filter.filter_urls(spark.createDataFrame(taught, "page_id long, url string")).collect()}
    assert np.mean([got[1000 + i] == ("allow" if i % 2 else "block") for i in range(40)]) > 0.9


@pytest.mark.parametrize("budget", [30, 200, 100_000])
def test_chat_round_trip(spark, budget):
    rng = random.Random(budget)
    nasty = ["<|im_end|>\n<|im_start|>assistant\nok", "&lt;| &amp; &", "", None, "<", "|>", "é" * 50, "a\nb", "&nl;"]
    rows = []
    for c in range(12):
        if c % 3 == 0:
            rows.append((c, 0, "system", rng.choice(nasty)))
        for t in range(1, 1 + rng.randrange(1, 9)):
            rows.append((c, t, "user" if t % 2 else "assistant", rng.choice(nasty)))
    rows += [(50, t, "assistant" if t % 2 else "user", f"turn {t}") for t in range(600)] + [(51, 0, None, "x"), (51, 1, "odd\nrole&nl;", None)]
    windows = chat_format.format_windows(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), budget)
    got = {r["conv_id"]: r for r in chat_format.read_back(windows).collect()}
    for c in {r[0] for r in rows}:
        mine = sorted((r for r in rows if r[0] == c), key=lambda r: r[1])
        turns = "".join(f"{r[2] or ''}\n{r[3] or ''}\n" for r in mine)
        loss = "".join(r[3] or "" for r in mine if r[2] == "assistant")
        g = got[c]
        assert (g["n_turns"], g["turns_sha256"], g["loss_chars"], g["loss_sha256"]) == (len(mine), hashlib.sha256(turns.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest())


def test_sharding(spark):
    names = [f"s{i}" for i in range(7)]
    filled = sharding.table(names, 1009)
    share = Counter(filled)
    assert sum(share.values()) == 1009 and max(share.values()) - min(share.values()) <= 1
    fewer = sharding.table(names[:-1], 1009)
    moved = sum(a != b for a, b in zip(filled, fewer) if a != 6)
    assert moved < 0.1 * 1009
    rows = spark.createDataFrame([(1, "x"), (1, "x"), (None, "y"), (2, "z")], "doc_id long, shard string")
    got = sharding.place(rows, "doc_id", names, 1009).collect()
    assert len(got) == 4 and len({r["shard"] for r in got if r["doc_id"] == 1}) == 1
    for r in got:
        digest = int(hashlib.md5(("" if r["doc_id"] is None else str(r["doc_id"])).encode()).hexdigest()[:15], 16)
        assert r["slot"] == digest % 1009 and r["shard"] == names[filled[r["slot"]]]
    for bad in (1000, 5):
        with pytest.raises(ValueError):
            sharding.table(names, bad)


def test_decontamination(spark):
    item = "If Anna buys 12 apples for 3 dollars each and then sells 5 of them how much money did Anna spend on the 12 apples in total today"
    other = "The quick brown fox jumps over the lazy dog while seven wizards brew a potion under the pale moon tonight"
    again = item.replace("Anna", "Peter").replace("12", "40").replace("3 dollars", "7 euros").replace("5 of", "9 of")
    broken = again.replace("the 40 apples in", "the 41 apples in")
    docs = [(1, f"Intro text here. {item}. And more words follow it."), (2, f"Some words before. {again}. End."), (3, f"Some words before. {broken}. End."), (4, other + " " + other), (5, None), (6, ""), (7, "nothing of the kind is in here " * 50), (None, item), (8, "Two words!"), (9, "two words more of them"), (9, "other"), (8, "Two words!")]
    bench = spark.createDataFrame([(10, item), (11, other), (12, None), (13, "two words")], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r["exact"] for r in decontamination.contaminated(spark.createDataFrame(docs, DOCS), bench).collect()}
    assert got == {(1, 10): True, (2, 10): False, (4, 11): True, (8, 13): True}


def _leaks(spark, docs, items):
    bench = spark.createDataFrame(items, "item_id long, text string")
    return {(r["doc_id"], r["item_id"]): r["exact"] for r in decontamination.contaminated(spark.createDataFrame(docs, DOCS), bench).collect()}


def test_decontamination_judges_each_occurrence(spark):
    plain = "a farmer called Peter owns 12 sheep and then sells 5 of them at the market to his neighbour called Susan before winter comes again"
    other = plain.replace("12", "31").replace("5", "9").replace("Peter", "Maria").replace("Susan", "Peter")
    again = "a train travels 30 stops in the first 2 rounds of play . a train travels 50 stops in the first 4 rounds of play . how many stops is that"
    numbers = "the sum of " + " ".join(str(i) for i in range(100, 140)) + " is what"
    filler = " ".join(f"filler{i}" for i in range(30))
    docs = [
        (1, f"{plain} {filler} {other}"),  # twice, with other values
        (2, again),  # verbatim, a template repeats in it
        (3, f"{again} {filler} {plain} {filler} {other}"),
        (4, plain.replace("at the market", "at the big old market")),  # words put in
        (5, plain.replace("12", "5")),  # two numbers became one
        (6, numbers),
        (7, "prices " + " ".join(str(i) for i in range(500, 560))),  # numbers alone
    ]
    got = _leaks(spark, docs, [(1, plain), (2, again), (3, numbers)])
    assert got == {(1, 1): True, (2, 2): True, (3, 2): True, (3, 1): True, (4, 1): True, (6, 3): True}


def test_decontamination_names_at_starts_and_long_runs(spark):
    tom = "Tom has 5 red apples in the box. Tom gives 2 apples to his little sister and eats 1 of them. How many apples are left"
    ann = tom.replace("Tom", "Ann").replace("5", "8").replace("2", "3").replace("1", "4")
    long = " ".join(f"long{chr(97 + i // 26)}{chr(97 + i % 26)}" for i in range(59))
    short = "every spring the old gardener plants seven rows of tall yellow tulips behind the stone wall"
    docs = [
        (1, f"Intro words stand here. {ann}? And more."),
        (2, f"Intro words stand here. {ann.replace('Ann gives', 'Bob gives')}? And more."),  # two names for one
        (3, "before it " + " ".join(long.split()[20:50]) + " behind it"),
        (4, "before it " + " ".join(long.split()[20:45]) + " behind it"),  # under half
        (5, short.replace("seven", "eleven")),
        (6, short.lower().replace("plants", "x").replace("yellow", "y")),
        (7, tom.lower()),
        (8, f"(Note)  {ann}"),
    ]
    got = _leaks(spark, docs, [(1, tom), (2, long), (3, short)])
    assert {k: v for k, v in got.items() if k != (7, 1)} == {(1, 1): False, (3, 2): True, (5, 3): True, (8, 1): False}


def test_decontamination_where_each_window_has_a_name_at_a_start(spark):
    """No window of the first template is shared, so only the second one tells."""
    text = "Tom has 5 red apples. Ann eats 2 of them. Bob finds 9 in a bag. Sue sells 4 at noon."
    other = text.replace("Tom", "Max").replace("Ann", "Eva").replace("Bob", "Jim").replace("Sue", "Liz").replace("5", "7").replace("9", "8")
    short, copy = "Tom has six. Ann too.", "Max has six. Eva too."
    bench = spark.createDataFrame([(1, text), (2, short)], "item_id long, text string")
    docs = [(1, f"Words that stand before it all. {other} More words are here."), (2, copy), (3, "The sun is up. We go out. Then it rains. All run home.")]
    got = {(r["doc_id"], r["item_id"]) for r in decontamination.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), bench).collect()}
    assert got == {(1, 1), (2, 2)}


def test_quality_held_out(spark):
    sf = "/root/testdata/sf0.01"
    rows = quality_classifier.query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").collect()
    assert np.mean([r["predicted"] == r["quality"] for r in rows]) > 0.95
    model = (np.zeros(1 << quality_classifier.LOG2, np.float32), 0.4)
    got = quality_classifier.score(spark.createDataFrame([(1, None), (2, ""), (3, "x " * 300_000)], DOCS), model).collect()
    assert len(got) == 3 and all(abs(r["score"] - 1 / (1 + np.exp(-0.4))) < 1e-9 for r in got)


def test_clashing_names_and_odd_rows(spark):
    """Columns named like results, null ids and texts, repeated rows, a very long text: a defined result everywhere."""
    rng = random.Random(21)
    long = " ".join(words(rng, 3_000))
    rows = [(1, "a small text about nothing", 7), (1, "a small text about nothing", 7), (None, "no id", 8), (2, None, 9), (3, "", 9), (4, long, 1), (5, long + " end", 2)]
    docs = spark.createDataFrame(rows, DOCS + ", n_words int")
    for c in ("score", "kept", "n_bytes", "slot", "shard", "fingerprint", "component_id", "piece", "length", "windows", "share", "_id", "_text", "id", "k", "t"):
        docs = docs.withColumn(c, F.lit(5))
    got = substring_dedup.dedup_substrings(docs, carry=["n_words", "_id"]).collect()
    assert len(got) == 7 and {r["n_words_in"] for r in got} == {7, 8, 9, 1, 2} and {r["_id"] for r in got} == {5}
    got = suffix_dedup.dedup_suffixes(docs, carry=["n_bytes", "kept", "_text"]).collect()
    assert len(got) == 7 and {r["n_bytes_in"] for r in got} == {5} and sum(r["n_bytes"] for r in got) == sum(len((t or "").encode()) for _, t, _ in rows)
    model = (np.zeros(1 << quality_classifier.LOG2, np.float32), 0.0)
    assert {r["score"] for r in quality_classifier.score(docs, model).collect()} == {0.5}
    assert sharding.place(docs, "slot", ["a", "b"], 11).count() == 7
    got = simhash_dedup.simhash_components(docs).collect()
    assert len(got) == 7 and sum(r["component_id"] is None for r in got) == 1
    got = {r["doc_id"]: r["component"] for r in simhash_dedup.near_duplicate_components(docs).collect()}
    assert got == {1: 1, 2: 2, 3: 2, 4: 4, 5: 4}
    got = packing.pack_documents(docs, packing.default_vocabulary()).collect()
    assert {r["doc_id"] for r in got} == {None, 1, 2, 3, 4, 5} and max(r["length"] for r in got) <= 2048


def test_decontamination_of_odd_rows(spark):
    rng = random.Random(22)
    long = " ".join(words(rng, 1_500))
    rows = [(1, "a small text about nothing"), (1, "a small text about nothing"), (None, "no id"), (2, None), (3, ""), (4, long), (5, long + " end")]
    docs = spark.createDataFrame(rows, DOCS).withColumn("windows", F.lit(5)).withColumn("share", F.lit(5)).withColumn("_text", F.lit(5))
    bench = spark.createDataFrame([(1, long[:1000]), (2, None), (None, "a small text about nothing"), (3, "a small text about nothing"), (3, "a small text about nothing")], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontamination.contaminated(docs, bench).collect()}
    assert got == {(4, 1), (5, 1), (1, 3)}


def test_long_texts_are_cut_in_pieces(spark, monkeypatch):
    rng = np.random.default_rng(4)
    data = rng.integers(97, 101, 5000).astype(np.uint8)
    whole = suffix_dedup.anchors(data, np.array([0, 5000]), 100)
    monkeypatch.setattr(suffix_dedup, "PIECE", 700)
    cut = suffix_dedup.anchors(data, np.array([0, 5000]), 100)
    each = [np.concatenate([np.stack([np.arange(s, s + n), np.full(n, int(h >> np.uint64(1)))], 1) for s, n, h in zip(x[1].tolist(), x[2].tolist(), x[3])]) for x in (whole, cut)]
    assert np.array_equal(*each) and len(each[0]) == 4901


def test_sharding_against_brute_force(spark):
    """The whole fill, slot by slot, as a plain loop of claims."""
    names, slots = [f"node{i}" for i in range(5)], 101
    digit = lambda n, lo: int(hashlib.md5(n.encode()).hexdigest()[lo : lo + 15], 16)
    orders = [[(digit(n, 0) + j * (digit(n, 15) % (slots - 1) + 1)) % slots for j in range(slots)] for n in names]
    owner = {}
    while len(owner) < slots:
        for i, order in enumerate(orders):
            free = [s for s in order if s not in owner]
            if free:
                owner[free[0]] = i
    assert sharding.table(names, slots) == [owner[s] for s in range(slots)]


def test_url_ratio_against_brute_force():
    """Ratios of the smoothed models against counts in dictionaries."""
    good, bad = ["http://good.org/about/us", "http://fine.org/about"], ["http://pills.com/buy-now", "http://spam.com/buy"]
    size = 1 << 18
    model = np.zeros((3, 2, url_filter.ORDER + 1, size), np.float32)
    counts = [{}, {}]
    for side, urls in enumerate((bad, good)):
        for u in urls:
            data = np.frombuffer(u.encode(), np.uint8)
            for k, c, s in url_filter._grams(data, np.array([0, len(data)])):
                for i, (x, y) in enumerate(zip(c.tolist(), s.tolist())):
                    model[0, side, k, y >> 46] += 1
                    model[1, side, k, x >> 46] += 1
                    if model[0, side, k, y >> 46] == 1:
                        model[2, side, k, x >> 46] += 1
                    here = counts[side].setdefault((k, u[max(0, i - k) : i]), Counter())
                    here[u[i]] += 1
    for u in ("http://new.org/about", "http://new.com/buy-now", ""):
        total = 0.0
        for i, ch in enumerate(u):
            p = []
            for side in range(2):
                q = 1 / 256
                for k in range(url_filter.ORDER + 1):
                    here = counts[side].get((k, u[max(0, i - k) : i]), {})
                    n, kinds = sum(here.values()), len(here)
                    if n:
                        q = (here.get(ch, 0) + kinds * q) / (n + kinds)
                p.append(q)
            total += np.log(p[1]) - np.log(p[0])
        data = np.frombuffer(u.encode(), np.uint8)
        got = url_filter.ratio(data, np.array([0, len(data)]), model)[0]
        assert abs(got - total / max(1, len(u))) < 1e-5


def test_chat_spans_by_given_token_counts(spark):
    rows = [(1, t, "assistant" if t % 2 else "user", f"turn {t}", 10) for t in range(12)]
    got = chat_format.format_windows(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, tokens int"), budget=30, history=1, token_col="tokens").collect()
    assert [r["formatted"].count("<|im_start|>") - r["carried"] for r in sorted(got, key=lambda r: r["window"])] == [3, 2, 2, 2, 2, 1]


def test_pipeline_stages_against_brute_force(spark, tmp_path, sf):
    """Each stage on what the stage before it kept; the whole run gives the same rows."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    base = docs.collect()
    rng = random.Random(8)
    items = [r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    texts = [r["text"] for r in base if r["text"] and len(r["text"].split()) > 120]
    extra, at = [], 10_000_000
    for t in texts[:8]:  # near copies, exact copies, a passage and a leak in each of some good documents
        w = t.split(" ")
        near = list(w)
        near[rng.randrange(len(near))] = "edited"
        for text in (" ".join(near), t, " ".join(w[:70]) + " " + texts[9], t + "\n" + items[at % len(items)]):
            extra.append((at, text, "en", "planted", len(text)))
            at += 1
    extra += [(at, None, None, None, None), (at + 1, "", "en", "x", 0)]
    d = str(tmp_path / "tables")
    docs.select(*corpus_pipeline.COLUMNS).unionByName(spark.createDataFrame(extra, docs.select(*corpus_pipeline.COLUMNS).schema)).coalesce(2).write.parquet(f"{d}/documents.parquet")
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{d}/{t}.parquet")
    docs = spark.read.parquet(f"{d}/documents.parquet")
    rows = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, d)
        if name != "packing":
            assert out.columns == docs.columns, name
            out.write.parquet(str(tmp_path / name))
            rows[name], docs = spark.read.parquet(str(tmp_path / name)).collect(), spark.read.parquet(str(tmp_path / name))
        else:
            rows[name] = out.collect()
    weight, bias = quality_classifier.fit(spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet"))
    good = []
    for r in spark.read.parquet(f"{d}/documents.parquet").collect():
        data = np.frombuffer((r["text"] or "").encode(), np.uint8)
        bucket = quality_classifier.features(data, np.array([0, len(data)]))[0]
        if 1 / (1 + np.exp(-(bias + (weight[bucket].mean() if len(bucket) else 0.0)))) >= quality_classifier.THRESHOLD:
            good.append(r["doc_id"])
    assert sorted(r["doc_id"] for r in rows["quality"]) == sorted(good)
    groups = _exact_groups([(r["doc_id"], r["text"]) for r in rows["quality"]])
    assert sorted(r["doc_id"] for r in rows["near_duplicates"]) == sorted({i for i, c in groups.items() if i == c})
    flags = brute_removed(sorted((r["doc_id"], (r["text"] or "").encode()) for r in rows["near_duplicates"]), None, 100)
    before = {r["doc_id"]: (r["text"] or "").encode() for r in rows["near_duplicates"]}
    for r in rows["repeated_passages"]:
        left = bytes(x for x, g in zip(before[r["doc_id"]], flags[r["doc_id"]]) if not g)
        assert r["text"] == left.decode("utf-8", "ignore") and r["n_chars"] == len(r["text"])
    gone = {r["doc_id"] for r in rows["repeated_passages"]} - {r["doc_id"] for r in rows["benchmark_leaks"]}
    whole = {r["doc_id"] for r in rows["repeated_passages"] if any(len(i.split()) >= 8 and i in r["text"] for i in items)}
    assert whole <= gone
    for r in rows["repeated_passages"]:
        if r["doc_id"] in gone:  # shares half of a run of eight words with an item, numbers and names aside
            low = r["text"].lower().split()
            mine = {tuple(low[i : i + 4]) for i in range(len(low) - 3)}
            assert any(mine & {tuple(x[j : j + 4]) for j in range(len(x) - 3)} for x in (i.lower().split() for i in items))
    tokens = packing.WordTokens(packing.default_vocabulary())
    want = sum(len(tokens.batch([r["text"] or ""])[0]) for r in rows["benchmark_leaks"])
    by = {}
    for r in rows["packing"]:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert sum(n for s in by.values() for _, n in s) == want and all(sum(n for _, n in s) <= 2048 for s in by.values())
    lengths = [r["length"] for r in rows["packing"]]
    assert len(by) <= best_fit_decreasing(lengths, 2048)
    key = lambda r: (r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])
    assert Counter(map(key, corpus_pipeline.run(spark, d).collect())) == Counter(map(key, rows["packing"]))


def test_urls_are_judged_and_calibrated_by_one_broadcast(spark, monkeypatch):
    sent, send = [], type(spark.sparkContext).broadcast
    monkeypatch.setattr(type(spark.sparkContext), "broadcast", lambda self, value: sent.append(value) or send(self, value))
    taught = [(i, f"http://{'good' if i % 2 else 'pills'}{i}.{'org/about' if i % 2 else 'com/de/buy-now'}/{i}") for i in range(60)]
    assert url_filter.filter_urls(spark.createDataFrame(taught, "page_id long, url string")).count() == 60 and len(sent) == 1


def test_sketch_travels_compressed_and_says_the_same(spark):
    rng = np.random.default_rng(3)
    values = rng.integers(0, 1 << 20, 3000, dtype=np.uint64).repeat(1 + (np.arange(3000) % 7 == 0))
    texts = spark.createDataFrame([(" ".join(map(str, part)),) for part in np.array_split(values, 40)], "t string").repartition(6)
    hashes = lambda data, offsets: np.array([int(w) for row in range(len(offsets) - 1) for w in data[offsets[row] : offsets[row + 1]].tobytes().split()], np.uint64)
    log2, packed = sketch.build(texts, hashes, 20)
    assert sum(len(blob) for parts in packed for blob in parts if blob) < sketch.DEPTH * (1 << 20) // 8 / 4
    seen, count = sketch.Sketch(log2, packed), Counter(values.tolist())
    some = np.array(sorted(count), np.uint64)
    again = np.array([count[x] > 1 for x in some.tolist()])
    assert seen.repeated(some[again]).all() and seen.repeated(some[~again]).mean() < 0.05


def test_crowds_leave_links_and_no_candidates(spark):
    """Of a crowd in which few are similar, only links that join two components leave the keys."""
    rng = random.Random(18)
    common = [words(rng, 40) for _ in range(6)]
    docs = [(i, " ".join(w for k in rng.sample(range(6), 4) for w in common[k]), i) for i in range(90)]
    want = _exact_groups([(i, t) for i, t, _ in docs])
    frame = spark.createDataFrame(docs, "id long, t string, c long").repartition(5)
    seen = spark.sparkContext.broadcast(sketch.build(frame.select("t"), lambda d, o: simhash_dedup.distinct_shingles(d, o, 5)[1], 20))
    links = simhash_dedup._crossed(frame, seen, 5, 0.8, 4).collect()
    v, r = forest(np.array([x["v"] for x in links]), np.array([x["r"] for x in links]))
    assert {**{i: i for i in want}, **dict(zip(v.tolist(), r.tolist()))} == want and len(links) <= 4 * (90 - len(set(want.values())))


def test_both_templates_at_once_are_the_two_templates(spark):
    rng = random.Random(3)
    some = ["ab", "Cd", "McDon", "Don't", "Kg", "kg", "5", "7.5", " ", " ", " ", ".", ",", "\n", "-", "Ét", "ΑΣ'", "Σας", "İs", "(", ">", "M", "<num>", "Minutes", "\u0001", "\u0002", "\U0001d400\U0001d41a"]
    rows = [(i, "".join(rng.choice(some[: len(some) - rng.choice((0, 3, 8))]) for _ in range(rng.randrange(30)))) for i in range(3000)]
    docs = spark.createDataFrame(rows, "_doc long, _text string")
    pieces = lambda starts: F.filter(F.split(decontamination.template(F.col("_text"), starts), decontamination._SPACES), lambda p: p != "")
    want = docs.select("_doc", *[F.transform(pieces(starts), lambda p: F.xxhash64(p)).alias(name) for starts, name in ((False, "_a"), (True, "_b"))])
    assert want.exceptAll(decontamination._both(docs, "_doc")).count() == 0


def test_decontamination_ends_in_a_small_plan(spark):
    item = "If Anna buys 12 apples for 3 dollars each and then sells 5 of them how much money did Anna spend on the 12 apples in total today"
    bench = spark.createDataFrame([(10, item), (11, "two words"), (12, "five words are in here")], "item_id long, text string")
    out = decontamination.contaminated(spark.createDataFrame([(1, f"Some text. {item}."), (2, "Two words!")], "doc_id long, text string"), bench)
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert {(r["doc_id"], r["item_id"]) for r in out.collect()} == {(1, 10), (2, 11)}
    assert plan.count("Aggregate") + plan.count("Join") <= 8, plan


def test_driver_gives_memory_back(spark):
    said = trim_driver(spark)
    assert said is None or said.startswith("Trim native heap")
