"""Small tables with nulls, empty and repeated rows, ties and clashing column names, against plain computations."""

import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from boxpath.llm import common, decontamination, language_id, media_ogg, ngram_join, packing, regions, substring_dedup, token_counts, token_files, toxicity, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n long, h1 long, part int, length int, row long, key long, spans string"


def make_texts():
    rng = random.Random(5)
    vocabulary = ["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta", "theta", "iota", "kappa", "lam", "mu", "nu", "Xi,", "omi.", "pi"]
    base = [" ".join(rng.choice(vocabulary) for _ in range(rng.randint(20, 90))) for _ in range(24)]
    texts = list(base) + [base[0], base[1], base[1]]
    for k in (2, 3, 4):  # near copies and shared passages
        w = base[k].split()
        w[len(w) // 2] = "changed"
        texts.append(" ".join(w))
        texts.append("own start here " + " ".join(base[k].split()[:17]) + " own end")
    shuffled = base[5].split()
    texts.append(" ".join(shuffled[12:] + shuffled[:12]))
    texts += [None, "", "   ", "a", "x y", "\n\n", "1 2 3", "é  x\t\ty", "<|endoftext|> it's", " ".join(["same"] * 40), " ".join(["same"] * 40)]
    return texts


TEXTS = make_texts()


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, ["en", "fr", None][i % 3], "s", 0, 1, 1, 1, 1, 1, 1, "x") for i, t in enumerate(TEXTS)]
    rows += [(None, TEXTS[0], "en", "s", 0, 1, 1, 1, 1, 1, 1, "x"), (7, TEXTS[7], "en", "s", 0, 1, 1, 1, 1, 1, 1, "x")]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def collect(df, *names):
    return sorted((tuple(r[n] for n in names) for r in df.collect()), key=str)


def everything(docs):
    return [(r["doc_id"], r["text"]) for r in docs.collect()]


# ---- shared pieces


def test_word_hashes_follow_the_words_at_any_slab():
    for t in TEXTS:
        data = (t or "").encode()
        whole = common.word_hashes(data)
        assert len(whole) == len(data.split())
        assert (common.word_hashes(data, slab=8) == whole).all()
        same = {}
        for w, h in zip(data.split(), whole.tolist()):
            assert same.setdefault(w, h) == h


def test_encoder_equals_the_library():
    path = common.tokenizer_path("byte_bpe_50k.json")
    e = common.ByteLevelEncoder(path, capacity=20)
    rng = random.Random(1)
    odd = ["".join(rng.choice(["a", "b", ".", ",", " ", "\n", "\t", "'s", "1", "é", "!", "<|endoftext|>", "\x85"]) for _ in range(rng.randint(0, 12))) for _ in range(600)]
    for t, ids in zip(odd, e.encode_all(odd, group_chars=50)):
        assert ids.tolist() == e.tokenizer.encode(t, add_special_tokens=False).ids


# ---- 1


def plain_components(rows, width, percent):
    sets, lead = [], {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets.append((i, frozenset(tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))) if w else frozenset()))
    lead = {i: i for i, _ in sets if i is not None}

    def root(x):
        while lead[x] != x:
            x = lead[x]
        return x

    for a, (i, s) in enumerate(sets):
        for j, t in sets[:a]:
            if s and t and i is not None and j is not None and 100 * len(s & t) >= percent * len(s | t):
                x, y = sorted((root(i), root(j)))
                lead[y] = x
    return sorted(((i, len(s), None if i is None else root(i)) for i, s in sets), key=str)


@pytest.mark.parametrize("width,percent,leaf,points,most", [(4, 85, 32, 20_000, 8_000_000), (2, 60, 2, 4, 90), (1, 40, 3, 3, 60)])
def test_join_equals_brute_force(docs, monkeypatch, width, percent, leaf, points, most):
    monkeypatch.setattr(regions, "LEAF", leaf)
    monkeypatch.setattr(regions, "ROUNDS", 2)
    monkeypatch.setattr(ngram_join, "REGION_POINTS", points)  # small bounds: regions are cut on the cluster, some dealt in blocks
    monkeypatch.setattr(ngram_join, "CLUSTER_SHINGLES", most)
    got = collect(ngram_join.ngram_join(docs, width, percent), "doc_id", "n_shingles", "component_id")
    assert got == plain_components(everything(docs), width, percent)


@pytest.mark.parametrize("width,percent,load,points", [(4, 80, 0.05, 20_000), (4, 85, 0.2, 4), (2, 60, 0.1, 4), (2, 40, 0.02, 20_000)])
def test_join_equals_brute_force_across_levels_of_size(docs, monkeypatch, width, percent, load, points):
    monkeypatch.setattr(ngram_join, "LOAD", load)  # levels part where the small documents are
    monkeypatch.setattr(regions, "ROUNDS", 1)
    monkeypatch.setattr(ngram_join, "REGION_POINTS", points)
    levels = ngram_join.Levels(percent)
    n = np.arange(1, 200)
    assert len(set(levels.of(n).tolist())) > 2 and levels.border(n).any()
    for a in n.tolist():  # whoever may link is of the same level, or at its border
        b = n[(n >= a) & (a * 100 >= n * percent)]
        assert ((levels.of(b) == levels.of(np.array([a]))) | (levels.border(b) & (levels.of(b) - 1 == levels.of(np.array([a]))))).all()
    got = collect(ngram_join.ngram_join(docs, width, percent), "doc_id", "n_shingles", "component_id")
    assert got == plain_components(everything(docs), width, percent)


def test_large_unrelated_documents_are_no_cluster(spark, monkeypatch):
    rng, written = np.random.default_rng(3), []
    common = " ".join(f"shared{k}" for k in range(300))
    texts = [" ".join(map(str, rng.integers(0, 10**9, 7000))) + " " + common for _ in range(12)]
    texts.append(" ".join(texts[0].split()[100:]))
    for m in (ngram_join, regions):
        kept = m.materialise
        monkeypatch.setattr(m, "materialise", lambda df, name, kept=kept: written.append(name) or kept(df, name))
    monkeypatch.setattr(ngram_join, "CLUSTER_SHINGLES", 30_000)  # two of them fit
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in ngram_join.ngram_join(docs, 5, 80).collect()}
    assert got == {k: k for k in range(12)} | {12: 0}
    assert "large_regions" in written and "cut_regions" not in written


def test_links_of_replicas_are_found_in_blocks(spark):
    rows = [(1, node, 4, b"x", home) for node in range(40) for home in (node % 2 == 0,)]
    stuck = spark.createDataFrame(rows, regions.ROWS).withColumn("w", F.lit(40.0)).withColumn("m", F.lit(40))
    met = set()
    for region in [r["at"] for r in regions._blocks(stuck, 20).groupBy("region").agg(F.collect_set(F.struct("node", "home")).alias("at")).collect()]:
        met |= {frozenset((a["node"], b["node"])) for a in region for b in region if a["home"] or b["home"]}
    assert all(frozenset((a, b)) in met for a in range(0, 40, 2) for b in range(40) if a != b)


def near_copies(rng, groups=30, each=12, size=60):
    sets = []
    for _ in range(groups):
        base = rng.choice(2**40, size, replace=False).astype(np.uint64)
        for _ in range(each):
            own = base.copy()
            own[rng.choice(size, rng.integers(0, 9), replace=False)] = rng.choice(2**40, 1).astype(np.uint64)
            sets.append(np.unique(own))
    return sets


def test_regions_part_and_find_every_link():
    rng = np.random.default_rng(4)
    sets = near_copies(rng)
    counts = np.stack([np.bincount((s % np.uint64(256)).astype(np.int64), minlength=256).astype(np.uint8) for s in sets])
    sizes = np.array([len(s) for s in sets])
    linked = {(i, j) for i in range(len(sets)) for j in range(i) if 100 * (c := len(np.intersect1d(sets[i], sets[j]))) >= 85 * (len(sets[i]) + len(sets[j]) - c)}
    for space in (regions.JaccardSpace(sets, 85), regions.CountSpace(sizes, counts, 85)):
        tally = {}
        label = regions.join(space, leaf=8, tally=tally)
        assert all(label[i] == label[j] for i, j in linked)
        assert tally["regions"] > 30 and tally["distances"] < len(sets) ** 2 / 4  # regions recurse, and part the points
        if isinstance(space, regions.JaccardSpace):
            lead = list(range(len(sets)))
            for i, j in sorted(linked):
                lead = [lead[j] if x == lead[i] else x for x in lead]
            assert len(set(zip(lead, label.tolist()))) == len(set(lead)) == len(set(label.tolist()))


def test_count_distances_never_hide_a_link():
    rng = np.random.default_rng(9)
    sets = near_copies(rng, 6, 10, 40)
    counts = np.stack([np.bincount((s % np.uint64(256)).astype(np.int64), minlength=256).astype(np.uint8) for s in sets])
    exact, bound = regions.JaccardSpace(sets, 85), regions.CountSpace(np.array([len(s) for s in sets]), counts, 85)
    idx = np.arange(len(sets))
    for p in idx:
        a, b = (s.linked(p, idx, s.distances(p, idx)) for s in (exact, bound))
        assert not (a & ~b).any() and (bound.distances(p, idx)[a] <= bound.reach(idx)[a]).all() and (exact.distances(p, idx)[a] <= exact.reach(idx)[a]).all()


def test_groups_that_batches_cut_are_whole():
    import pyarrow as pa

    rng = random.Random(3)
    for _ in range(50):
        keys = sorted(rng.randint(0, 6) for _ in range(rng.randint(0, 30)))
        batches, at = [], 0
        while at < len(keys):
            n = rng.randint(0, 5)
            batches.append(pa.RecordBatch.from_pydict({"k": pa.array(keys[at : at + n], pa.int64())}))
            at += n
        tables = [t["k"].to_pylist() for t in common.grouped(iter(batches), "k")]
        assert sum(tables, []) == keys and all(not set(a) & set(b) for k, a in enumerate(tables) for b in tables[:k])


def test_join_of_nothing(none):
    assert ngram_join.ngram_join(none).collect() == []


def test_contraction_of_a_chain(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(30)] + [(100, 101)], "a long, b long")
    got = {r["node"]: r["root"] for r in ngram_join.components(edges).collect()}
    assert all(got[k] == 0 for k in range(1, 31)) and got[101] == 100


# ---- 2


def test_ogg(docs, none):
    for r in media_ogg.ogg_media(docs).collect():
        t = TEXTS[r["doc_id"]] if r["doc_id"] is not None else TEXTS[0]
        raw = media_ogg.pad((t or "").encode())
        assert r["payload_sha256"] == hashlib.sha256(raw).hexdigest() and r["tail_crc32"] == zlib.crc32(raw[-64:]) and len(raw) % 64 == 0 and raw
    assert media_ogg.ogg_media(none).collect() == []


def test_ogg_pages_are_checked():
    data = bytes(range(256)) * 900
    media = media_ogg.to_ogg(data)
    back, info = media_ogg.from_ogg(media)
    assert back == data and info["duration"] == len(data) / media_ogg.RATE and info["marks"] == -(-len(data) // media_ogg.RATE) and info["pages"] > 2
    assert media_ogg.page_crc(b"OggS") == 0x5FB0A94F or media_ogg.page_crc(b"") == 0
    for bad in (media[:-5], media[:500] + bytes([media[500] ^ 1]) + media[501:], media[27:]):
        with pytest.raises(media_ogg.OggError):
            media_ogg.read_ogg(bad)


def bitwise_crc(data):
    c = 0
    for b in data:
        c ^= b << 24
        for _ in range(8):
            c = (c << 1 ^ 0x04C11DB7) & 0xFFFFFFFF if c & 0x80000000 else c << 1
    return c


def test_ogg_checksum():
    for data in (b"", b"a", b"OggS" * 9, bytes(range(256))):
        assert media_ogg.page_crc(data) == bitwise_crc(data)


# ---- 3


def test_tiling():
    u = lambda s: np.array([ord(c) for c in s], dtype=np.uint64)
    assert sorted(decontamination.tiles(u("abcdefghij"), u("fghijxxabcde"), 3)) == [(0, 7, 5), (5, 0, 5)]
    assert decontamination.tiles(u("aaaa"), u("aaaaaaaa"), 2) == [(0, 0, 4)]
    assert decontamination.tiles(u("abc"), u("xbcx"), 3) == [] and decontamination.tiles(u(""), u("abc"), 1) == []


def plain_tiles(item, doc, least):
    """The longest common run of unmarked words, again and again; ties to the earlier place in the item, then in the document."""
    item, doc, out = list(item), list(doc), []
    while True:
        best = (0, 0, 0)
        for i in range(len(item)):
            for d in range(len(doc)):
                n = 0
                while i + n < len(item) and d + n < len(doc) and item[i + n] == doc[d + n] is not None:
                    n += 1
                best = max(best, (n, -i, -d))
        n, i, d = best[0], -best[1], -best[2]
        if n < least:
            return out
        out.append((i, d, n))
        item[i : i + n], doc[d : d + n] = [None] * n, [None] * n


@pytest.mark.parametrize("seed", range(3))
def test_tiling_equals_plain_search(seed):
    rng = random.Random(seed)
    for _ in range(60):
        item = [rng.randint(1, rng.choice((1, 2, 4, 9))) for _ in range(rng.randint(0, 14))]
        doc = [rng.choice(item) if item and rng.random() < 0.5 else rng.randint(1, 9) for _ in range(rng.randint(0, 10))]
        if item:
            k = rng.randint(0, len(item))
            doc = doc[:4] + item[k:] + doc[4:] + item[:k]
        for least in (1, 2, 3):
            assert decontamination.tiles(np.array(item, dtype=np.uint64), np.array(doc, dtype=np.uint64), least) == plain_tiles(item, doc, least)


def test_tiling_of_one_word_said_again_and_again():
    import time

    began = time.process_time()
    got = decontamination.tiles(np.ones(300, dtype=np.uint64), np.ones(60_000, dtype=np.uint64), 5)
    assert got == [(0, 0, 300)] and time.process_time() - began < 30


def test_contamination(spark, docs, none):
    item = " ".join(TEXTS[5].split()[:24])
    items = spark.createDataFrame([(1, item, 3), (2, "nothing of this kind stands there", 3), (3, None, 3), (None, "", 3)], "item_id long, text string, doc_id int")
    got = collect(decontamination.contamination(docs, items), "doc_id", "item_id", "coverage")
    moved = next(i for i, t in enumerate(TEXTS) if t and i != 5 and sorted(t.split()) == sorted(TEXTS[5].split()))
    assert set(got) == {(5, 1, 1.0), (moved, 1, 1.0)}  # the second holds it in another order
    assert collect(decontamination.contamination(docs, items, block_words=10), "doc_id", "item_id", "coverage") == got
    assert decontamination.contamination(none, items).collect() == [] and decontamination.contamination(docs, items.limit(0)).collect() == []


# ---- 4, 5, 10


@pytest.mark.parametrize("head", [0, 5, 10_000])
def test_token_counts(docs, head):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(common.tokenizer_path("word_bpe_49k.json"))
    want = sorted(((i, len((x or "").encode()), len(t.encode(x or "", add_special_tokens=False).ids)) for i, x in everything(docs)), key=str)
    assert collect(token_counts.token_counts(docs, head_rows=head), "doc_id", "n_bytes", "n_tokens") == want


def test_token_files(docs, none):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(common.tokenizer_path("byte_bpe_50k.json"))
    rows = [(i, x) for i, x in everything(docs) if i is not None and i != 7]
    got = {r["doc_id"]: r for r in token_files.token_files(docs.where("doc_id is not null and doc_id <> 7")).collect()}
    start = 0
    for i, x in sorted(rows):
        ids = np.array(t.encode(x or "", add_special_tokens=False).ids + [0], dtype="<u4")
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert token_files.token_files(none).collect() == []
    assert token_files.token_files(docs).count() == docs.count()


def test_any_token_is_reached():
    rng = np.random.default_rng(3)
    for ids in (rng.integers(0, 50257, 5000), np.minimum(rng.geometric(0.01, 3000), 60000), np.zeros(9), np.zeros(0)):
        ids = ids.astype(np.uint32)
        f = token_files.AddressableFile.of(token_files.encode_file([4, None], [len(ids) // 2, len(ids) - len(ids) // 2], ids))
        assert [d.tolist() for d in f.documents(ids_at_once=100)] == [f.document(0).tolist(), f.document(1).tolist()]
        assert (f.slice(0, len(ids)) == ids).all() and (np.concatenate([f.document(0), f.document(1)]) == ids).all()
        assert all(f[k] == ids[k] for k in range(0, len(ids), 97))


def test_one_token_is_read_from_a_file_by_offset(docs):
    table = token_files.write_token_files(docs, file_ids=500)
    rows = table.collect()
    assert len(rows) > 3 and sum(r["n_docs"] for r in rows) == docs.count()
    for r in rows:
        f = token_files.AddressableFile.open(r["path"])
        touched = []
        plain, f.read = f.read, lambda offset, size: touched.append(size) or plain(offset, size)
        one = f[r["n_ids"] // 2]
        assert sum(touched) < 200  # no block is decoded
        assert one == f.slice(0, r["n_ids"])[r["n_ids"] // 2]


def test_packing(docs, none):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(common.tokenizer_path("byte_bpe_50k.json"))
    got = packing.pack_documents(docs, capacity=64).collect()
    want = sum(len(t.encode(x or "", add_special_tokens=False).ids) + 1 for _, x in everything(docs))
    assert sum(r["length"] for r in got) == want
    ids = {i: np.array(t.encode(x or "", add_special_tokens=False).ids + [2], dtype="<u4") for i, x in everything(docs)}
    at = {}
    for r in sorted(got, key=lambda r: (r["sequence_id"], r["offset"])):
        assert r["offset"] == at.get(r["sequence_id"], 0)
        at[r["sequence_id"]] = r["offset"] + r["length"]
        assert r["ids_crc32"] == zlib.crc32(ids[r["doc_id"]][r["start"] : r["start"] + r["length"]].tobytes())
    assert max(at.values()) <= 64
    assert packing.pack_documents(none).collect() == []


def least_sequences(lengths, capacity):
    """No packing takes fewer: lengths over a half never share, and what fits beside them is bounded by volume, for every cut of small lengths."""
    best = 0
    for cut in range(capacity // 2 + 1):
        alone = int((lengths > capacity - cut).sum())
        halves = lengths[(lengths <= capacity - cut) & (lengths > capacity // 2)]
        rest = int(lengths[(lengths <= capacity // 2) & (lengths >= cut)].sum()) - (capacity * len(halves) - int(halves.sum()))
        best = max(best, alone + len(halves) + max(0, -(-rest // capacity)))
    return best


def test_configurations_are_optimal_on_small_programmes():
    """Against every pattern at once, by weak duality: the best pattern is worth no more than one sequence at the prices of the solution."""
    rng = np.random.default_rng(2)
    for capacity, sizes in ((20, [7, 9, 11, 13]), (30, [4, 7, 11]), (100, [50, 34, 33, 26])):
        demand = rng.integers(1, 40, len(sizes)).tolist()
        solved = packing.configurations(sizes, demand, capacity)
        made = sum(np.array(p) * t for p, t in solved)
        assert (made >= np.array(demand) - 1e-6).all() and all(np.dot(p, sizes) <= capacity for p, _ in solved)
        patterns = [()]
        for s in sizes:
            patterns = [(*p, n) for p in patterns for n in range(capacity // s + 1) if np.dot((*p, n), sizes[: len(p) + 1]) <= capacity]
        basis = np.array([p for p, _ in solved], dtype=float)
        prices = np.linalg.solve(basis, np.ones(len(sizes)))
        assert max(np.dot(p, prices) for p in patterns) <= 1 + 1e-6


@pytest.mark.parametrize("seed", range(4))
def test_plans_are_valid_and_tight(seed):
    rng = np.random.default_rng(seed)
    lengths = rng.integers(1, 1025, 3000)
    h = {int(a): int(b) for a, b in zip(*np.unique(lengths, return_counts=True))}
    plan = packing.pack_lengths(h)
    used, count = np.zeros(plan.sequences, dtype=int), {}
    for length, rank, n, first, _ in plan.places:
        used[first : first + n] += length
        assert rank == count.get(length, 0)
        count[length] = rank + n
    assert count == h and used.max() <= 1024
    assert plan.configured > 0.9 * sum(c for n, c in h.items() if 341 < n < 1024)
    assert plan.sequences <= 1.001 * packing.best_fit_decreasing(h).sequences + 1
    assert plan.sequences <= 1.005 * least_sequences(lengths, 1024)


# ---- 6


def test_segments_are_those_of_brute_force():
    rng = random.Random(2)
    for _ in range(200):
        n = rng.randint(1, 14)
        hits = sorted((i, float(rng.choice([-2, -1, 1, 2, 3]))) for i in rng.sample(range(n), rng.randint(0, n)))
        score = [toxicity.DRIFT] * n
        for i, s in hits:
            score[i] = s
        total = np.concatenate(([0], np.cumsum(score)))

        def best(a, b):  # the largest-scoring segments, left and right of it again (shortest among equals)
            found = [(-(total[j] - total[i]), j - i, i, j) for i in range(a, b) for j in range(i + 1, b + 1) if total[j] - total[i] > 0]
            if not found:
                return []
            _, _, i, j = min(found)
            return best(a, i) + [(i, j - 1)] + best(j, b)

        got = toxicity.maximal_segments(hits)
        want = best(0, n)
        assert sorted(round(s, 9) for *_, s in got) == sorted(round(total[b + 1] - total[a], 9) for a, b in want)  # all of them
        assert all(any(a <= x and y <= b for x, y in want) or any(x <= a and b <= y for x, y in want) for a, b, _ in got)
        assert all(abs(total[b + 1] - total[a] - s) < 1e-9 for a, b, s in got)


def test_toxicity(spark, none):
    rng = random.Random(8)
    rows = [(i, " ".join(rng.choice("one two three four five six".split()) for _ in range(30)) + (" rotten filth" if i % 4 == 0 else "")) for i in range(240)] + [(900, None), (901, "")]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, toxic int")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(240)] + [(None, 1), (5, None)], "doc_id long, toxic int")
    got = {r["doc_id"]: r for r in toxicity.toxicity(docs, labels).collect()}
    assert all(got[i]["predicted"] == int(i % 4 == 0) for i in range(240))
    assert all(0 <= got[i]["score"] <= 1 for i in (900, 901)) and len(got) == 242
    assert toxicity.toxicity(none, labels).collect() == []


def test_log_odds_equal_the_formula_in_both_directions(spark):
    import math

    counts = {"filth": (40, 2), "nice": (3, 300), "the": (100, 900), "rare": (1, 1), "odd": (5, 0)}
    rows = spark.createDataFrame([(t, a, b) for t, (a, b) in counts.items()], "token string, a long, b long")
    got = toxicity.log_odds(rows, prior=50.0, least_z=1.0)
    n1, n0 = (sum(c[k] for c in counts.values()) for k in (0, 1))
    for t, (a, b) in counts.items():
        alpha = 0.5 + 50.0 * (a + b) / (n1 + n0)
        odds = math.log((a + alpha) / (n1 + 50 - a - alpha)) - math.log((b + alpha) / (n0 + 50 - b - alpha))
        z = abs(odds) / math.sqrt(1 / (a + alpha) + 1 / (b + alpha))
        assert (t in got) == (z >= 1 and a + b >= 5)
        if t in got:
            assert abs(got[t][0] - max(-toxicity.MOST, min(toxicity.MOST, odds))) < 1e-9 and abs(got[t][1] - z) < 1e-9
    assert got["filth"][0] > 0 > got["nice"][0]


def test_scan_scores_every_occurrence():
    scores = toxicity._Scores(toxicity.Model({"rotten": (3.0, 9.0), "filth": (3.0, 9.0)}))
    plain = " ".join(["word"] * 40)
    words, found = toxicity.scan(scores, f"rotten filth {plain} rotten filth".split())
    assert words == 44 and found == [(0, 1, 6.0), (42, 43, 6.0)]
    words, found = toxicity.scan(scores, f"rotten {plain} filth {plain} rotten filth rotten filth".split())  # words met apart before
    assert found[-1] == (82, 85, 12.0)


def test_segments_take_linear_time():
    import time

    began = time.process_time()
    got = toxicity.maximal_segments([(20 * i, 1.0) for i in range(60_000)])
    assert len(got) == 60_000 and time.process_time() - began < 20


# ---- 7


def plain_dedup(rows, width=13):
    low, out = {}, []
    for i, t in rows:
        w = (t or "").encode().split()
        for k in range(len(w) - width + 1):
            g = tuple(w[k : k + width])
            if i is not None:
                low[g] = min(i, low.get(g, i))
    for i, t in rows:
        w = (t or "").encode().split()
        gone = {k + j for k in range(len(w) - width + 1) if i is not None and low[tuple(w[k : k + width])] < i for j in range(width)}
        out.append((i, len(w), len(gone), hashlib.sha256(b" ".join(x for k, x in enumerate(w) if k not in gone)).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("fan", [32, 3])
def test_automaton_finds_every_occurrence(monkeypatch, fan):
    monkeypatch.setattr(substring_dedup, "FAN", fan)  # beyond so many words, several letters spell one
    rng = random.Random(6)
    for width in (3, 13):
        source = [np.array([rng.randint(1, 30) for _ in range(rng.randint(0, 60))], dtype=np.uint64) for _ in range(6)]
        a, phrases = substring_dedup.PhraseAutomaton(width), {}
        for k, s in enumerate(source):
            at = sorted(rng.sample(range(max(0, len(s) - width + 1)), max(0, len(s) - width + 1) // 3))
            a.add(s, np.array(at, dtype=np.int64), k)
            for i in at:
                phrases.setdefault(s[i : i + width].tobytes(), []).append(k)
        a.compile()
        for doc_id in (0, 3, 9):
            t = np.concatenate([s[rng.randint(0, 5) :][: rng.randint(0, 50)] for s in rng.sample(source, 4)] + [np.arange(5, dtype=np.uint64)])
            want = np.zeros(len(t), dtype=bool)
            for i in range(len(t) - width + 1):
                if min(phrases.get(t[i : i + width].tobytes(), [99])) < doc_id:
                    want[i : i + width] = True
            got = a.covered(t, doc_id)
            # runs across neighbouring windows of one passage are occurrences too, of the same earlier document
            whole = np.zeros(len(t), dtype=bool)
            for i in range(len(t) - width + 1):
                if any(s[j : j + width].tobytes() == t[i : i + width].tobytes() for k, s in enumerate(source) if k < doc_id for j in range(len(s) - width + 1)):
                    whole[i : i + width] = True
            assert not (want & ~got).any() and not (got & ~whole).any()


def test_dedup_equals_brute_force(docs, none):
    want = plain_dedup(everything(docs))
    assert collect(substring_dedup.substring_dedup(docs), "doc_id", "n_words", "n_removed", "kept_sha256") == want
    spans = substring_dedup.repeated_spans(common.texts(docs), 13, shard_windows=20, shard_documents=2).collect()  # many shards, copied
    assert {r["doc_id"] for r in spans} == {r[0] for r in want if r[2]}
    assert substring_dedup.substring_dedup(none).collect() == []


def test_removal_keeps_columns(docs):
    out = substring_dedup.remove_repeats(docs)
    assert out.columns == docs.columns and out.count() == docs.count()


# ---- 8


def test_gradient():
    rng = np.random.default_rng(0)
    net = {k: v.astype(np.float64) for k, v in language_id.new_network(3).items()}
    data, y = rng.integers(60, 70, (6, 5)).astype(np.uint8), np.array([0, 1, 2, 0, 1])
    _, grad = language_id.loss_and_gradient(net, data, y)
    for k in net:
        i = (65, 2) if k.startswith("in") else tuple(rng.integers(s) for s in net[k].shape)
        net[k][i] += 1e-3
        up, _ = language_id.loss_and_gradient(net, data, y)
        net[k][i] -= 2e-3
        down, _ = language_id.loss_and_gradient(net, data, y)
        net[k][i] += 1e-3
        assert abs((up - down) / 2e-3 - grad[k][i]) < 1e-5


def test_language(docs, none):
    got = language_id.language_id(docs).collect()
    assert len(got) == docs.count()
    by = {r["doc_id"]: r for r in got}
    for i, t in enumerate(TEXTS):
        assert (by[i]["lang_pred"] == "und") == (t is None or not any(map(str.isalpha, t))) and 0 <= by[i]["score"] <= 1
    assert language_id.language_id(none).collect() == []


# ---- 9


def test_warc(spark):
    body = "<p>" + "x" * 200
    rows = [(5, "http://a/", body), (3, "http://b/", body), (9, None, body), (1, "u", "short"), (2, "u", "short"), (4, "u", None), (6, "u", "é" * 60), (None, "u", body)]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, digest int")
    got = {r["page_id"]: (r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in warc.warc_bundles(pages).collect()}
    for i, _, h in rows:
        data = (h or "").encode()
        kind = ("revisit", 3) if i in (5, 9) else ("response", None)
        assert got[i] == (len(data), hashlib.sha256(data).hexdigest(), *kind)
    assert warc.warc_bundles(pages.limit(0)).collect() == []


def test_warc_judges_rows_of_one_page_id_by_their_own_payload(spark):
    a, b, c = ("<p>" + x * 200 for x in "abc")
    rows = [(1, "u", a), (2, "u", b), (5, "u", a), (5, "u", c), (6, "u", a), (6, "u", b)]
    got = collect(warc.warc_bundles(spark.createDataFrame(rows, "page_id long, url string, html string")), "page_id", "payload_digest", "record_type", "refers_to")
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    revisit = {(5, a): 1, (6, a): 1, (6, b): 2}
    assert got == sorted(((i, sha(t), "revisit" if (i, t) in revisit else "response", revisit.get((i, t))) for i, _, t in rows), key=str)


def test_a_record_is_read_from_its_file_by_offset(spark):
    rows = [(k, "http://x/", "".join(random.Random(k).choices("abcdefgh", k=20_000))) for k in range(60)]
    table = warc.write_bundles(spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)).collect()
    assert sum(r["records"] for r in table) == 60
    r = table[0]
    b, touched = warc.Bundle.open(r["path"]), []
    plain, b.read = b.read, lambda offset, size: touched.append(size) or plain(offset, size)
    page = r["ids"][len(r["ids"]) // 2]
    got = b.record(r["frame"][len(r["ids"]) // 2], r["offset"][len(r["ids"]) // 2])
    assert got.payload.decode() == rows[page][2] and sum(touched) < r["n_bytes"] / 2


def test_frames_are_independent():
    w = warc.BundleWriter(frame_bytes=300)
    for i in range(20):
        w.add(i, warc.record("response", str(i), "http://x/", "d", b"payload %d" % i * i))
    data, index = w.finish()
    b = warc.Bundle.of(data)
    assert len(b.frames) > 5
    for i, frame, offset in random.Random(1).sample(index, 20):
        assert b.record(frame, offset).payload == b"payload %d" % i * i
    with pytest.raises(ValueError):
        warc.Bundle.of(data[:-1] + b"\0")
