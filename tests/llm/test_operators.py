"""The training-data operators against brute force, on small tables with every odd case, and on the smallest given tables."""

import collections
import hashlib
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from snapfold.llm import chaining, dartminhash, forest, mixing, mixing_model, packing, quality_bayes, robust_rules, sharding, suffixes
from snapfold.llm.common import n_words, table
from snapfold.llm.queries import QUERIES, tokenizer_path

WORD = r"[^\x20\x09-\x0D]+"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, class string, `_t` string"


def words(t):
    return re.findall(WORD, t or "")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in any column, empty and very long texts, ties, repeated rows, columns with clashing names."""
    rng = np.random.default_rng(3)
    vocabulary = ["".join(rng.choice(list("abcdeéß"), rng.integers(2, 8))) for _ in range(300)]
    prose = lambda n: " ".join(rng.choice(vocabulary, n))
    passage, base = prose(60), prose(120)
    near = base.split()
    near[50] = "changed"
    texts = [None, "", " \t\n ", "one", "one", "A b c d", prose(4000) + " #$%", passage, prose(40) + "\n" + passage + "\n" + prose(30), prose(20) + " " + passage, base, base, " ".join(near), "x " * 500, "é" * 150 + " " + "é" * 150, "a" * 300]
    rows = [(i, t, None if i == 3 else "en", None if i == 5 else f"s{i % 3}", None if t is None else len(t), i, "c", "t") for i, t in enumerate(texts)]
    rows += [rows[10], (None, "no number", "en", "s0", 9, 1, "c", "t"), (None, None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return table(spark, sf, "documents")


@pytest.fixture(scope="module")
def local(docs):
    return docs.orderBy("doc_id").toPandas()


def test_all_eleven_are_registered():
    import __spark_entry__ as e

    assert {f"op{n}" for n in range(1, 11)} == {k.split("_")[0] for k in QUERIES}
    assert "pipeline" in e.queries()


# ---------------------------------------------------------------- sharding


def test_sharding(odd, none, docs):
    for d in (odd, docs):
        p = sharding.shard_documents(d).toPandas()
        assert len(p) == d.count()
        for _, g in p.groupby("shard"):
            assert sorted(g.slot) == list(range(len(g)))
        assert ((p.grown_shard == p.shard) | (p.grown_shard == 8)).all()
        assert p.groupby(p.doc_id.astype(str)).shard.nunique().max() == 1
    assert sharding.shard_documents(none).count() == 0
    p = sharding.shard_documents(odd).toPandas().set_index("doc_id")
    assert p.loc[0, "size"] == 1 and p.loc[0, "text_crc32"] == 0
    q = sharding.shard_documents(docs).join(docs.select("doc_id", "text"), "doc_id").toPandas()
    assert all(r.text_crc32 == zlib.crc32(r.text.encode()) and r.size == len(r.text.encode()) + 1 for r in q.itertuples())


def test_shares_follow_weights(spark):
    keys = spark.range(20000).withColumnRenamed("id", "k")
    n = sharding.assign_shards(keys, "k", [1.0, 2.0, 0.0, 1.0]).groupBy("shard").count().toPandas().set_index("shard")["count"]
    assert 2 not in n and abs(n[1] / n.sum() - 0.5) < 0.02 and abs(n[0] / n.sum() - 0.25) < 0.02


# ---------------------------------------------------------------- mixing


def filled(sizes, pattern=(3, 1, 2), share=1.5, most=2.0):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight, open_, left, out = {s: pattern[i % 3] for i, s in enumerate(order)}, set(order), share * sum(sizes.values()), {}
    while open_:
        level = left / sum(weight[s] for s in open_)
        full = {s for s in open_ if level * weight[s] > most * sizes[s]}
        if not full:
            return out | {s: level * weight[s] for s in open_}
        for s in full:
            out[s] = most * sizes[s]
            left -= out[s]
        open_ -= full
    return out


def test_mixing_targets_and_takes(odd, none, docs):
    for d in (odd, docs):
        p = mixing.mix_plan(d).toPandas()
        assert len(p) == d.count()
        p["key"] = p.source.where(p.source.notna(), None)
        sizes = {None if s != s else s: int(x) for s, x in p.groupby("source", dropna=False)["size"].sum().items()}
        want = filled(sizes)
        for s, g in p.groupby("source", dropna=False):
            s = None if s != s else s
            assert g.source_size.iloc[0] == sizes[s] and abs(g.target.iloc[0] - want[s]) < 1e-6 * max(1, want[s])
            assert abs(g.taken.sum() - want[s]) <= max(1, g["size"].max())
        assert (p.taken <= 2 * p["size"]).all() and (p.taken >= 0).all()
    assert mixing.mix_plan(none).count() == 0 and mixing.mix(none).columns == none.columns


def test_mix_repeats_whole_rows(docs):
    plan = mixing.mix_plan(docs).groupBy().agg(F.sum("taken_copies")).first()[0]
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns and mixed.count() == plan
    assert mixed.select(F.sum(n_words("text"))).first()[0] == mixing.mix_plan(docs).agg(F.sum("taken")).first()[0]


def test_mix_keeps_clashing_columns(odd):
    got = mixing.mix(odd).filter("doc_id = 6").select("size").distinct().collect()
    assert all(r[0] == 6 for r in got)


# ---------------------------------------------------------------- packing


def test_packing_is_a_round_trip(odd, none, docs, local):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokenizer_path())
    for d in (odd.filter("doc_id is not null").dropDuplicates(["doc_id"]), docs):
        p = packing.pack_documents(d, tokenizer_path()).toPandas()
        texts = {r.doc_id: r.text or "" for r in d.collect()}
        for doc, g in p.groupby("doc_id"):
            ids = np.array([*tok.encode(texts[doc], add_special_tokens=False).ids, 1], "<u4")
            g = g.sort_values("start")
            assert g.start.iloc[0] == 0 and (g.start + g.length).iloc[-1] == len(ids) == g.doc_tokens.iloc[0]
            assert (g.start.iloc[1:].values == (g.start + g.length).iloc[:-1].values).all()
            assert all(zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32 for r in g.itertuples())
        assert set(p.doc_id) == set(texts)
        for _, g in p.groupby("sequence_id"):
            g = g.sort_values("offset")
            assert (g.offset.values == np.concatenate([[0], np.cumsum(g.length)[:-1]])).all() and g.length.sum() <= 2048 and len(g) <= 256
    assert p.length.sum() / 2048 / p.sequence_id.nunique() > 0.97
    assert packing.pack_documents(none, tokenizer_path()).count() == 0


def test_packing_under_three_limits():
    limits = packing.Limits(tokens=100, segments=3, loss_tokens=60, block=64)
    rng = np.random.default_rng(1)
    rows = [(i, np.arange(n, dtype="<u4"), int(rng.integers(0, n))) for i, n in enumerate(rng.integers(1, 90, 500))]
    for cut in (True, False):
        got = list(packing.pack_rows(iter(rows), limits, 0, cut))
        by = collections.defaultdict(list)
        for r in got:
            by[r[5]].append(r)
        assert sum(r[2] for r in got) == sum(len(r[1]) for r in rows)
        assert all(sum(r[2] for r in b) <= 100 and len(b) <= 3 and sum(r[7] for r in b) <= 60 for b in by.values())


# ---------------------------------------------------------------- substring dedup


def brute_suffix(rows, length=100):
    seen, out = {}, {}
    for doc, text in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        b = (text or "").encode()
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - length + 1):
            w = b[k : k + length]
            if seen.setdefault(w, (doc, k)) != (doc, k):
                gone[k : k + length] = True
        runs = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out[doc] = (len(b), int(gone.sum()), runs, hashlib.sha256(np.frombuffer(b, np.uint8)[~gone].tobytes()).hexdigest())
    return out


def test_suffix_dedup(odd, none, docs, local):
    for d, rows in ((odd.filter("doc_id is not null"), odd.filter("doc_id is not null").select("doc_id", "text").distinct().collect()), (docs, list(zip(local.doc_id, local.text, strict=True)))):
        want = brute_suffix(rows)
        got = suffixes.dedup_digest(d).collect()
        assert len(got) == d.count()
        assert {r[0]: tuple(r[1:]) for r in got} == want
    assert suffixes.dedup_digest(odd).count() == odd.count() and suffixes.dedup_digest(none).count() == 0
    assert sum(r[2] for r in got) > 1000


def test_suffix_blocks_do_not_change_the_result(spark, monkeypatch):
    rng = np.random.default_rng(5)
    core = bytes(rng.integers(97, 101, 150)).decode()
    rows = [(i, bytes(rng.integers(97, 123, 40)).decode() + core[int(rng.integers(0, 30)) :] + bytes(rng.integers(97, 123, 40)).decode()) for i in range(60)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_suffix(rows)
    monkeypatch.setattr(suffixes, "BLOCK", 7)
    c, w = [], []
    contexts = [r[1].encode() for r in rows]
    n = len(contexts)
    back, count = np.full(n, 10), np.array([len(x) - 99 for x in contexts])
    args = (np.zeros(n, np.int64), back, count, np.arange(n), np.zeros(n, np.int64), contexts, 100)
    whole = set(zip(*map(list, suffixes.later_windows(*args)), strict=True))
    for i in range(3):
        a, b = suffixes.later_windows(*args, (i, 3))
        c += list(a)
        w += list(b)
    assert set(zip(c, w, strict=True)) == whole
    assert {r[0]: tuple(r[1:]) for r in suffixes.dedup_digest(d).collect()} == want


def test_remove_repeats_keeps_valid_texts(odd, docs):
    kept = suffixes.remove_repeats(docs)
    assert kept.columns == docs.columns
    sizes = suffixes.dedup_digest(docs).agg(F.sum(F.col("n_bytes") - F.col("n_removed"))).first()[0]
    left = kept.agg(F.sum(F.octet_length("text"))).first()[0]
    assert sizes <= left <= sizes * 1.01 + 400
    assert kept.filter("n_chars <> length(text)").count() == docs.filter("n_chars <> length(text)").count()
    assert suffixes.remove_repeats(odd).columns == odd.columns


def test_collinear_chains(odd, none, docs, local):
    p = chaining.fuzzy_passages(odd).toPandas()
    assert set(zip(p.ref_doc_id, p.doc_id, strict=True)) >= {(7, 8), (7, 9), (10, 11), (10, 12)} and not set(p.doc_id) & {6, 13, 14, 15}
    assert chaining.fuzzy_passages(none).count() == 0
    p = chaining.fuzzy_passages(docs).toPandas()
    w = {d: words(t) for d, t in zip(local.doc_id, local.text, strict=True)}
    seen, hit = {}, collections.defaultdict(set)
    for doc in sorted(w):
        for i in range(len(w[doc]) - 49):
            g = tuple(w[doc][i : i + 50])
            if seen.setdefault(g, doc) != doc:
                hit[doc] |= set(range(i, i + 50))
    found = collections.defaultdict(set)
    for r in p.itertuples():
        found[r.doc_id] |= set(range(r.start_word, r.end_word))
        x, y = w[r.doc_id][r.start_word : r.end_word], w[r.ref_doc_id][r.ref_start_word : r.ref_end_word]
        assert min(len(x), len(y)) >= 50 and r.ref_doc_id < r.doc_id
        assert len(set(x) & set(y)) >= 0.6 * len(set(x))
    total = sum(map(len, hit.values()))
    assert total and sum(len(hit[k] & found[k]) for k in hit) >= 0.95 * total


def test_passages_whose_parts_occur_earlier(spark):
    """Each half of a passage is in documents before the first that has it whole, and some halves are very frequent."""
    rng = np.random.default_rng(11)
    prose = lambda n: [f"w{i}" for i in rng.integers(0, 1 << 40, n)]
    texts, want = [], []
    for copies in (1, 3, 40):
        whole = prose(60)
        texts += [prose(30) + part + prose(30) for part in (whole[:30], whole[30:]) for _ in range(copies)]
        want.append((len(texts), len(texts) + 1))
        texts += [prose(30) + whole + prose(30) for _ in range(2)]
    d = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    got = {(r.ref_doc_id, r.doc_id): (r.start_word, r.end_word, r.equal_words) for r in chaining.fuzzy_passages(d).collect()}
    assert all(got.get(w) == (30, 90, 60) for w in want), (want, got)


@pytest.mark.parametrize("copies", [10, 200])
def test_passages_of_frequent_phrases(spark, copies):
    """All that two documents have in common are phrases of seven words, each of which is in many others first: along one diagonal, and with a word put in."""
    rng = np.random.default_rng(13)
    prose = lambda n: [f"w{i}" for i in rng.integers(0, 1 << 40, n)]
    texts, want = [], []
    for put_in in ([], ["more"]):
        phrases = [prose(7) for _ in range(8)]
        texts += [prose(30) + phrase + prose(30) for phrase in phrases for _ in range(copies)]
        one, other = ([w for i, phrase in enumerate(phrases) for w in phrase + prose(1) + (put_in if x and i == 3 else [])] for x in (0, 1))
        want.append((len(texts), len(texts) + 1))
        texts += [prose(40) + one + prose(40), prose(25) + other + prose(40)]
    d = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    got = {(r.ref_doc_id, r.doc_id): r.equal_words for r in chaining.fuzzy_passages(d).collect()}
    assert set(got) == set(want) and min(got.values()) >= 50, (want, got)


def test_frequent_places_by_plain_comparison(monkeypatch):
    """Pairs of a frequent seed's places that may pass are those of a comparison of all pairs, whatever is frequent beside them and however rows are cut into blocks."""
    rng, s = np.random.default_rng(14), chaining.ChainSettings()
    width = 2 * s.margin + s.k
    base = rng.integers(1, 1 << 14, (6, width)) * 4 + 2
    words = base[rng.integers(0, 6, 300)]
    words = np.where(rng.random(words.shape) < rng.choice([0.0, 0.05, 0.12, 0.3], (300, 1)), rng.integers(1, 1 << 14, words.shape) * 4 + 2, words).astype(np.uint16)
    words[:, 40:70] = words[0, 40:70]  # a phrase that all have, with the seed
    words[::7, :30] = 0
    key, doc, place = np.zeros(300, np.int64), np.arange(300), np.full(300, 500)
    equal = (words[:, None] == words[None]) & (words[:, None] != 0)
    want = {(i, j) for i in range(300) for j in range(i) if chaining.may_pass(equal[i, j][None], s)[0]}
    for plain, waiting in ((1000, 1 << 21), (4, 1 << 21), (4, 1000)):
        monkeypatch.setattr(chaining, "PLAIN", plain)
        monkeypatch.setattr(chaining, "WAITING", waiting)
        pairs = [p for i, j in chaining.straight_pairs(key, words, s) for p in zip(i.tolist(), j.tolist(), strict=True)]
        assert len(pairs) == len({tuple(sorted(p)) for p in pairs})  # none is compared twice
        got = {(int(r[0]), int(r[1])) for links in chaining.compared(key, doc, place, words, s) for r in links}
        assert got == want and 1000 < len(want) < 44_000


@pytest.mark.parametrize("changed", [0.1, 0.15, 0.2])
def test_fuzzy_passages_are_recalled(spark, changed):
    """Passages of 50 to 80 words, up to a share of whose words differ, in texts that have nothing else in common."""
    rng = np.random.default_rng(12)
    prose = lambda n: [f"w{i}" for i in rng.integers(0, 1 << 40, n)]
    texts, want = [], {}
    for n in [*range(50, 81)] * 2:
        one, lead = prose(n), [int(x) for x in rng.integers(5, 40, 2)]
        other = one[:]
        for at in rng.choice(n, int(changed * n + 1e-9), replace=False):
            other[at] = prose(1)[0]
        want[len(texts), len(texts) + 1] = set(range(lead[1], lead[1] + n))
        texts += [prose(lead[0]) + one + prose(20), prose(lead[1]) + other + prose(20)]
    d = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    got = collections.defaultdict(set)
    for r in chaining.fuzzy_passages(d).collect():
        assert r.identity >= 0.8 - 1e-6
        got[r.ref_doc_id, r.doc_id] |= set(range(r.start_word, r.end_word))
    assert np.mean([len(w & got[k]) >= 0.8 * len(w) for k, w in want.items()]) >= 0.95


def test_no_hopeful_chain_is_left_out():
    """What the quick test of a chain on one diagonal refuses gives no passage when it, or parts of it, are aligned; it refuses most that give none."""
    import pyarrow as pa

    rng, s, rows = np.random.default_rng(9), chaining.ChainSettings(k=4, words=24, margin=10), []
    for _ in range(400):
        n, shift = int(rng.integers(14, 70)), int(rng.integers(-5, 6))
        x = rng.integers(0, 1 << 32, n, dtype=np.uint64).astype(np.uint32)
        y = np.concatenate([rng.integers(0, 1 << 32, max(0, shift), dtype=np.uint64).astype(np.uint32), x[max(0, -shift) :]])
        y = np.where(rng.random(len(y)) < rng.uniform(0, 0.5), 1, y).astype(np.uint32)
        at = [i for i in range(n - s.k + 1) if 0 <= i + shift and i + shift + s.k <= len(y) and (x[i : i + s.k] == y[i + shift : i + shift + s.k]).all()]
        if at:
            a = np.array(at[:: int(rng.integers(1, 4))])
            rows.append((x, y, a, a + shift))
    blobs = lambda i: pa.array([r[i].tobytes() for r in rows], pa.binary())
    lists = lambda i, by: pa.array([(r[i] + by).tolist() for r in rows], pa.list_(pa.int64()))
    got = chaining.hopeful(blobs(0), blobs(1), lists(2, 100), lists(3, 200), np.full(len(rows), 100), np.full(len(rows), 200), s)
    want = np.array([bool(list(chaining.passages(x, y, a, b, np.ones(len(a), int), s))) for x, y, a, b in rows])
    assert not (want & ~got).any() and want.sum() > 50 and (~got).sum() > 50 and (got == want).mean() > 0.9


def test_links_of_a_pair_are_one_row():
    """However many places two rows share beside a frequent seed, their links are one row, which says how far they reach."""
    rng, s = np.random.default_rng(15), chaining.ChainSettings()
    words = np.tile((rng.integers(1, 1 << 14, 2 * s.margin + s.k) * 4 + 2).astype(np.uint16), (40, 1))
    words[:, :20] = rng.integers(1, 1 << 14, (40, 20)) * 4 + 2
    links = np.concatenate(list(chaining.compared(np.zeros(40, np.int64), np.arange(40), np.full(40, 500), words, s)))
    assert len(links) == 40 * 39 // 2 and (links[:, 4] == 20 - s.margin).all() and (links[:, 5] == s.margin).all()


def test_straight_chains_are_aligned_together():
    """Passages found for many chains at once are those of each chain by itself."""
    import pyarrow as pa

    rng, s, rows = np.random.default_rng(16), chaining.ChainSettings(k=4, words=24, margin=30), []
    for _ in range(500):
        n, shift = int(rng.integers(20, 140)), int(rng.integers(-5, 6))
        x = rng.integers(0, 1 << 32, n, dtype=np.uint64).astype(np.uint32)
        y = np.concatenate([rng.integers(0, 1 << 32, max(0, shift), dtype=np.uint64).astype(np.uint32), x[max(0, -shift) :]])
        y = np.where(rng.random(len(y)) < rng.uniform(0, 0.4), 1, y).astype(np.uint32)
        at = [i for i in range(n - s.k + 1) if 0 <= i + shift and i + shift + s.k <= len(y) and (x[i : i + s.k] == y[i + shift : i + shift + s.k]).all()]
        if at:
            a = np.array(at[: int(rng.integers(1, 9))])
            rows.append((x, y, a, a + shift))
    blobs = lambda i: pa.array([r[i].tobytes() for r in rows], pa.binary())
    lists = lambda i, by: pa.array([(r[i] + by).tolist() for r in rows], pa.list_(pa.int64()))
    some, begin, end, same = chaining.judged(blobs(0), blobs(1), lists(2, 100), lists(3, 200), np.full(len(rows), 100), np.full(len(rows), 200), s)
    done = 0
    for i, (x, y, a, b) in enumerate(rows):
        if end[i]:
            shift = b[0] - a[0]
            assert [p[:6] for p in chaining.passages(x, y, a, b, np.ones(len(a), int), s)] == [(begin[i], end[i], begin[i] + shift, end[i] + shift, len(a), same[i])] and some[i]
            done += 1
    assert done > 100


def test_large_group_of_a_frequent_seed_is_not_held_whole(monkeypatch):
    """All pairs are compared, and no more than a block and a batch of rows is in memory at once."""
    import pyarrow as pa

    s, asked, seen = chaining.ChainSettings(), [], collections.Counter()

    def compared(key, doc, place, blob, s):
        asked.append(len(key))
        assert (blob[:, 0] == doc % 1000).all()
        for k in np.unique(key):
            own = np.sort(doc[key == k])
            seen.update((int(k), int(a), int(b)) for i, a in enumerate(own) for b in own[i + 1 :])
        yield np.zeros((0, 6), np.int64)

    monkeypatch.setattr(chaining, "BLOCK", 64)
    monkeypatch.setattr(chaining, "compared", compared)
    sizes = {1: 3, 2: 500, 3: 1, 4: 64, 5: 33, 6: 30, 7: 129}
    key = np.repeat(list(sizes), list(sizes.values()))
    doc = np.arange(len(key))
    width = 2 * s.margin + s.k
    words = [np.full(width, d % 1000, np.uint16).tobytes() for d in doc]
    batches = (pa.record_batch([pa.array(key[x : x + 20]), pa.array(doc[x : x + 20]), pa.array(doc[x : x + 20]), pa.array(words[x : x + 20], pa.binary())], names=["key", "doc", "place", "words"]) for x in range(0, len(key), 20))
    assert sum(b.num_rows for b in chaining.compared_batches(batches, s)) == 0
    want = {(k, int(a), int(b)) for k in sizes for own in [doc[key == k]] for i, a in enumerate(own) for b in own[i + 1 :]}
    assert set(seen) == want and max(asked) <= 64 + 20


def test_parts_of_a_chain_that_hold_nothing_are_not_aligned(monkeypatch):
    """A chain of scattered seeds is aligned whole, and no part of it again; a passage at its end is still found."""
    rng, s, asked, align = np.random.default_rng(18), chaining.ChainSettings(), [], chaining.align
    monkeypatch.setattr(chaining, "align", lambda *x: (asked.append(len(x[2])), align(*x))[1])
    x, y = (rng.integers(0, 1 << 32, 900, np.uint32) for _ in range(2))
    a = np.arange(100, 500, 50)
    for at in a:
        y[at : at + 6] = x[at : at + 6]
    assert not list(chaining.passages(x, y, a, a, np.ones(len(a), int), s)) and asked == [len(a)]
    y[700:760] = x[700:760]
    a = np.append(a, [710, 740])
    found = list(chaining.passages(x, y, a, a, np.ones(len(a), int), s))
    assert len(found) == 1 and found[0][:2] == (700, 760) and found[0][5] == 60 and len(asked) < 8


def test_long_chains_do_not_pad_all_others():
    size = np.sort(np.append(np.full(999, 60), [20_000, 19_000]))
    parts = list(chaining.padded_parts(np.arange(len(size)), size, 1 << 18))
    assert (np.concatenate(parts) == np.arange(len(size))).all()
    assert all(len(p) * (size[p[-1]] + 1) <= 1 << 18 or len(p) == 1 for p in parts)


def test_fenwick_chains_are_the_best():
    rng = np.random.default_rng(2)
    for _ in range(30):
        n = int(rng.integers(2, 12))
        a, b = rng.integers(0, 40, n), rng.integers(0, 40, n)
        order = np.lexsort([b, a])
        best = [5.0] * n
        for x, i in enumerate(order):
            for j in order[:x]:
                if a[j] < a[i] and b[j] < b[i]:
                    best[i] = max(best[i], best[j] + 5 - 0.05 * (a[i] + b[i] - a[j] - b[j]))
        chain = chaining.chains(a, b, 5, 0.1)[0]
        x, y = a[chain], b[chain]
        score = 5 * len(chain) - 0.05 * (x[-1] - x[0] + y[-1] - y[0])
        assert abs(score - max(best)) < 1e-9 and (len(chain) == 1 or ((np.diff(x) > 0).all() and (np.diff(y) > 0).all()))
        assert sorted(np.concatenate(chaining.chains(a, b, 5, 0.1))) == list(range(n))


# ---------------------------------------------------------------- near duplicates


def shingle_set(t):
    w = words(t)
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else None


def brute_near(rows, least=0.8):
    sets = {d: shingle_set(t) for d, t in rows}
    texts, label = dict(rows), {d: d for d in sets}

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            same = texts[a] == texts[b]
            if same or (sets[a] and sets[b] and len(sets[a] & sets[b]) >= least * len(sets[a] | sets[b]) - 1e-9):
                x, y = find(a), find(b)
                label[max(x, y)] = min(x, y)
    return {d: find(d) for d in ids}


def test_dart_minhash(odd, none, docs, local):
    for d, rows in ((odd.filter("doc_id is not null"), [(r.doc_id, r.text) for r in odd.filter("doc_id is not null").dropDuplicates(["doc_id"]).collect()]), (docs, list(zip(local.doc_id, local.text, strict=True)))):
        got = dartminhash.near_duplicates(d).collect()
        assert len(got) == d.count()
        assert {r.doc_id: r.component_id for r in got} == brute_near(rows)
        assert all(r.kept == (r.doc_id == r.component_id) for r in got)
    assert dartminhash.near_duplicates(odd).count() == odd.count() and dartminhash.near_duplicates(none).count() == 0
    assert dartminhash.drop_near_duplicates(odd).columns == odd.columns


def test_large_buckets_in_blocks(docs, local):
    s = dartminhash.NearSettings(pair_bucket=1, block=2)
    assert {r.doc_id: r.component_id for r in dartminhash.near_duplicates(docs, s).collect()} == brute_near(list(zip(local.doc_id, local.text, strict=True)))


@pytest.mark.parametrize("overlap", [0.3, 0.6, 0.9])
def test_darts_estimate_weighted_jaccard(overlap):
    rng = np.random.default_rng(4)
    n, k = 400, 1024
    element = rng.integers(1, 1 << 62, n).astype(np.uint64)
    a, b = rng.integers(1, 6, n).astype(float), rng.integers(1, 6, n).astype(float)
    b[rng.random(n) < overlap] = 0
    truth = np.minimum(a, b).sum() / np.maximum(a, b).sum()
    has = np.flatnonzero(b > 0)
    owner = np.concatenate([np.zeros(n, np.int64), np.ones(len(has), np.int64)])
    sig = dartminhash.signatures(owner, np.concatenate([element, element[has]]), np.concatenate([a, b[has]]), 2, k, 1)
    assert (sig > 0).all() and abs((sig[0] == sig[1]).mean() - truth) < 4 * np.sqrt(truth * (1 - truth) / k) + 0.01


def test_forest(spark, none):
    rng = np.random.default_rng(6)
    base = rng.standard_normal((300, 24))
    x = np.concatenate([base, base[:80] + 0.05 * rng.standard_normal((80, 24)), base[:40], np.repeat(base[:1], 50, axis=0)]).astype(np.float32)
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(1000, None), (1001, [0.0] * 24), (1002, [None] + [1.0] * 23), (1003, [float("nan")] * 24), (1004, [float("inf")] * 24), (1005, []), (1006, [1.0, 2.0])]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {r.vec_id: r for r in forest.link_vectors(d, settings=forest.ForestSettings(leaf=16)).collect()}
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = u @ u.T >= 0.9
    label = np.arange(len(u))
    for _ in range(20):
        label = np.array([label[near[i]].min() for i in range(len(u))])
    assert all(got[i].n_links == near[i].sum() - 1 for i in range(len(u)))
    assert all(got[i].component_id == label[i] and got[i].kept == (label[i] == i) for i in range(len(u)))
    assert all(got[i].n_links == 0 and got[i].component_id == i and got[i].kept for i in range(1000, 1007))
    assert forest.link_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


@pytest.mark.parametrize("mean", [0.0, 0.8])
def test_deep_forests_keep_pairs_at_the_threshold(mean):
    """Production leaves over many vectors, with and without a strong common mean: recall of pairs at cosine 0.9, and what is kept does not grow with the table."""
    rng = np.random.default_rng(6)
    x = rng.standard_normal((20_000, 48)) * np.geomspace(2, 0.3, 48)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    x = x * (1 - mean * 0.5) + mean * 0.5 / np.sqrt(48)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    one, other = x[:500], rng.standard_normal((500, 48)) * np.geomspace(2, 0.3, 48)
    side = other - one * (one * other).sum(axis=1, keepdims=True)
    near = 0.9 * one + np.sqrt(1 - 0.81) * side / np.linalg.norm(side, axis=1, keepdims=True)
    sizes, counts = [], []
    for total in (20_000, 20_000_000):
        trees = forest.grown_forest(x, total, 0.9, forest.ForestSettings())
        together = np.zeros(500, bool)
        for t in trees:
            together |= forest.sharing(t, one, near)
        assert together.mean() >= 0.98, (total, len(trees))
        sizes.append(sum(sum(map(len, t.cuts)) + t.deep.size for t in trees) / len(trees))
        counts.append(len(trees))
    assert counts[1] > counts[0] and sizes[1] < 2 * 20_000 / 16 * trees[0].depth < 1 << trees[0].depth  # bounded by the sample and the depth
    row, leaf = trees[0].leaves(x[:2000])
    assert set(row) == set(range(2000)) and leaf.max() < 1 << trees[0].depth


# ---------------------------------------------------------------- scoring and quality


def test_unigram_base_and_held_out_gain(odd, none, docs, local):
    for d in (odd, docs):
        rows = d.select("doc_id", "text").collect()
        lower = str.maketrans({chr(65 + i): chr(97 + i) for i in range(26)})
        tokens = [[*words((r.text or "").translate(lower)), None] for r in rows]
        held = [zlib.crc32(("" if r.doc_id is None else str(r.doc_id)).encode()) % 5 == 1 for r in rows]
        c = collections.Counter(t for ts, h in zip(tokens, held, strict=True) if not h for t in ts)
        total, floor = sum(c.values()), sum(c.values()) + 0.5 * (len(c) + 1)
        want = sorted((str(r.doc_id), h, len(t), sum(c[x] > 0 for x in t), total, round(sum(np.log10((c[x] + 0.5) / floor) for x in t), 6)) for r, t, h in zip(rows, tokens, held, strict=True))
        p = mixing_model.score_texts(d).toPandas()
        got = sorted((str(None if x != x else int(x)), h, n, k, t, round(b, 6)) for x, h, n, k, t, b in zip(p.doc_id.astype(object).where(p.doc_id.notna(), float("nan")), p.held_out, p.n_tokens, p.n_known, p.train_tokens, p.base_score, strict=True))
        assert [x[:5] for x in got] == [x[:5] for x in want] and np.allclose([x[5] for x in got], [x[5] for x in want], atol=1e-5)
        assert np.isfinite(p.score).all() and (p.score < 0).all()
    own = p[p.held_out]
    assert -own.score.sum() * np.log2(10) / (own.score * -np.log2(10) / own.bits_per_byte).sum() < 2.9  # far below the 4.3 bits of a byte-wise code
    assert mixing_model.score_texts(none).count() == 0


def test_vocabulary_by_shuffle_gives_the_same(docs, monkeypatch):
    want = mixing_model.score_texts(docs).select("doc_id", "n_known", F.round("base_score", 5)).orderBy("doc_id").collect()
    monkeypatch.setattr(mixing_model, "VOCABULARY_BYTES", 0)
    assert mixing_model.score_texts(docs).select("doc_id", "n_known", F.round("base_score", 5)).orderBy("doc_id").collect() == want


def random_mixer(texts, settings=None, seed=1):
    """A lexicon of texts, and a mixer with random tables and weights."""
    m = mixing_model
    settings = settings or m.MixSettings(block=8, guides=3)
    words_of = collections.Counter(w for t in texts for w in words(t))
    hashed = {w: one_chunk(m, w) for w in words_of}
    top = sorted(words_of, key=lambda w: (-words_of[w], hashed[w]))
    byte = np.bincount(np.frombuffer(" ".join(texts).encode(), np.uint8), minlength=256)
    lexicon = m.Lexicon(np.array([hashed[w] for w in top], np.uint64), np.array([words_of[w] for w in top]), len(texts), 5, byte, settings)
    rng = np.random.default_rng(seed)
    tables = [rng.integers(-40, 40, 1 << 16).astype(np.int8) for _ in range(m.PREDICTORS)]
    return m.Mixer(lexicon, tables, rng.uniform(0, 0.6, (m.GATES, m.PREDICTORS)), settings), top


def one_chunk(m, text):
    return int(m.tokens_of(m.lowered(chunk_of([text])))[3][0])


def chunk_of(texts):
    import pyarrow as pa

    from snapfold.llm.bytekernel import chunks

    return next(iter(chunks(pa.array([t.encode() if isinstance(t, str) else t for t in texts], pa.binary()))))


LM_TEXTS = ["the cat and the dog and the end", "the dog is a cat", "an end to the cat"]


def test_scores_are_probabilities():
    """At a place, the probabilities of the end, the escape and all words add up to 1, and those of all bytes of a spelled word too."""
    m = mixing_model
    mixer, top = random_mixer(LM_TEXTS)
    units = m.Units(m.lowered(chunk_of(["the zq"])), mixer.lexicon)
    n = mixer.lexicon.code.words
    assert len(top) + 2 == n and units.symbol.tolist()[1:] == [1, n + ord("z"), n + ord("q"), n + 32, 0]
    for place, choices in ((0, range(n)), (1, range(n)), (2, range(n, n + 256)), (4, range(n, n + 256))):
        whole = 0.0
        for x in choices:
            units.symbol[place] = x
            d = m.Decisions(units, np.array([place]), mixer.lexicon.code)
            rows, gate = mixer.inputs(d)
            dot = (rows * mixer.weights[gate]).sum(axis=1) * m.STEP
            whole += np.prod(1 / (1 + np.exp(np.where(d.bit == 1, -dot, dot))))
        assert abs(whole - 1) < 1e-5


def test_scores_equal_a_plain_loop():
    """Decision by decision: contexts by name, a block's decisions teach the blocks to come, and rare words of training texts are spelled as well."""
    m = mixing_model
    mixer, top = random_mixer(LM_TEXTS)
    s, code, fold = mixer.settings, mixer.lexicon.code, lambda x: int(m.folded(np.array([x & (2**64 - 1)], np.uint64))[0])
    unit_of, prime = {w: i + 2 for i, w in enumerate(top)}, 0x9E3779B97F4A7C15

    def spread(symbol, depth):
        node = int(code.bits[symbol]) >> (int(code.length[symbol]) - depth)
        x = (node + ((symbol >= code.words) << 31)) * 0x9E3779B1 % 2**32
        return (x ^ (x >> 15)) * 0x85EBCA77 % 2**32

    def units(text):
        seen, guides, out = [], [], []
        for w in [*words(text.lower()), None]:
            h = [one_chunk(m, x) for x in seen[::-1][:3]] + [0] * 3
            g = (guides[::-1] + [0, 0])[:2]
            u = 0 if w is None else unit_of.get(w, 1)
            out.append((u, [0, g[0] + 1, (g[0] << 20) + g[1] + (1 << 40), h[0] + 3, h[0] * 5 + h[1] * prime, h[1] + h[2] * prime + 7]))
            for i, b in enumerate(w.encode() + b" " if u == 1 else b""):
                last = [sum(w.encode()[i - 1 - j] << (8 * j) for j in range(min(k, i))) + (k << 56) for k in range(1, 5)]
                prefix = int(chunk_of([w]).range_hash(np.array([0]), np.array([i]))[0])
                out.append((code.words + b, [last[0], last[1], last[1] + (g[0] << 32) + (1 << 60), last[2], last[3], prefix + prime]))
            seen.append(w)
            if 1 < u < 2 + mixer.lexicon.guides:
                guides.append(u)
        return out

    def score(text):
        weights, taught, total, todo = mixer.weights.astype(np.float32).astype(float), np.zeros(m.GATES), 0.0, units(text)
        for lo in range(0, len(todo), s.block):
            slope, more = np.zeros_like(weights), np.zeros(m.GATES)
            for symbol, context in todo[lo : lo + s.block]:
                for depth in range(code.length[symbol]):
                    x = np.array([t[((fold(c) + spread(symbol, depth)) % 2**32) >> 16] for t, c in zip(mixer.tables, context, strict=True)], float)
                    gates = m.WORD_GATES if symbol < code.words else [6 + g for g in m.BYTE_GATES]
                    gate = gates[min(depth, len(gates) - 1)] * m.KNOWN + int(x[3] != 0) + int(x[4] != 0)
                    sign = 2 * (int(code.bits[symbol]) >> (int(code.length[symbol]) - depth - 1) & 1) - 1
                    p = 1 / (1 + np.exp(-np.clip(sign * weights[gate] @ x * m.STEP, -12, 12)))
                    total += np.log10(p)
                    slope[gate] += (1 - p) * sign * x * m.STEP
                    more[gate] += p * (1 - p)
            taught += more
            weights += slope / (s.trust + 6 * taught)[:, None]
        return total

    texts = ["", "The cat and zebra THE dog", "an end to " + "the cat is unseen and dog " * 9, "qq"]
    got = mixer.log10(m.Units(m.lowered(chunk_of(texts)), mixer.lexicon))
    assert np.allclose(got, [score(t) for t in texts], rtol=1e-4, atol=1e-3)
    taught = m.Units(m.lowered(chunk_of(["the to"])), mixer.lexicon, teach=True).symbol.tolist()
    spelt = lambda w: [code.words + b for b in w.encode() + b" "]
    assert taught == [unit_of["the"], *spelt("the"), unit_of["to"], 1, *spelt("to"), 0]
    assert m.Units(m.lowered(chunk_of(["the to"])), mixer.lexicon, alone=True).symbol.tolist() == [unit_of["the"], 1, *spelt("to"), 0]
    few = random_mixer(LM_TEXTS, m.MixSettings(spelt=3))[0].lexicon  # words outside occur five times: they teach spelling enough
    assert m.Units(m.lowered(chunk_of(["the to"])), few, teach=True).symbol.tolist() == [unit_of["the"], unit_of["to"], 1, *spelt("to"), 0]


def test_decisions_are_told_from_the_code():
    """Bit, node and gate of each decision, also of the longest codes, by the code of its unit; a cell is made of the highest bits of a 32-bit sum, and its number is an index as it is."""
    m = mixing_model
    mixer, _ = random_mixer(LM_TEXTS)
    units = m.Units(m.lowered(chunk_of(["the zebra"])), mixer.lexicon)
    code = m.Code(2 ** np.arange(40), 2 ** np.arange(256 % 31 + 10))
    symbols = np.concatenate([np.arange(40), 40 + np.arange(18)])
    units.symbol, units.context = symbols.astype(np.int32), [np.full(len(symbols), c, np.uint32) for c in (0, 1, 2**31, 2**32 - 1, 77, 123456789)]
    d = m.Decisions(units, np.arange(len(symbols)), code)
    assert d.cells(3, 22).dtype == np.int64 and code.length.max() > 20
    at = 0
    for x in symbols.tolist():
        for depth in range(int(code.length[x])):
            node = int(code.bits[x]) >> (int(code.length[x]) - depth)
            gates = m.WORD_GATES if x < code.words else [6 + g for g in m.BYTE_GATES]
            mixed = (node + ((x >= code.words) << 31)) * 0x9E3779B1 % 2**32
            mixed = (mixed ^ (mixed >> 15)) * 0x85EBCA77 % 2**32
            assert (d.unit[at], d.gate[at]) == (x, gates[min(depth, len(gates) - 1)] * m.KNOWN)
            assert d.bit[at] == int(code.bits[x]) >> (int(code.length[x]) - depth - 1) & 1
            assert d.cells(3, 22)[at] == (2**32 - 1 + mixed) % 2**32 >> 10
            at += 1
    assert at == len(d.unit)


def test_words_find_their_units():
    """Also where many hashes begin alike, and those of no word."""
    m, rng = mixing_model, np.random.default_rng(17)
    for hashes in (np.zeros(0, np.uint64), rng.integers(0, 1 << 63, 1, np.uint64), rng.integers(0, 1 << 63, 5000, np.uint64) * np.uint64(2), np.arange(3000, dtype=np.uint64) + np.uint64(2**64 - 3000)):
        lexicon = m.Lexicon(rng.permutation(np.unique(hashes)), np.full(len(np.unique(hashes)), 3), 9, 0, np.ones(256, np.int64), m.MixSettings())
        unit = dict(zip(lexicon.hashes.tolist(), lexicon.unit.tolist(), strict=True))
        asked = np.concatenate([hashes, hashes ^ np.uint64(1), np.array([0, 2**64 - 1], np.uint64)])
        assert lexicon.units_of(asked).tolist() == [unit.get(h, 1) for h in asked.tolist()]


def test_the_last_block_of_a_text_is_scored_and_not_learnt(monkeypatch):
    """What a text's last decisions would teach has no use: each decision but these is added up once for each predictor and once for the curvature."""
    m = mixing_model
    mixer, _ = random_mixer(LM_TEXTS)
    units = m.Units(m.lowered(chunk_of(["the cat", "the dog is a cat and the end to an end and a dog", ""])), mixer.lexicon)
    taught, add_up = [], np.bincount
    monkeypatch.setattr(m.np, "bincount", lambda at, w, n: (taught.append(len(at)), add_up(at, w, n))[1])
    mixer.log10(units)
    monkeypatch.undo()
    begin, block = np.cumsum(units.size) - units.size, mixer.settings.block
    early = [b + i for b, n in zip(begin, units.size, strict=True) for i in range(n) if i // block < (n - 1) // block]
    assert early and sum(taught) == (1 + m.PREDICTORS) * int(mixer.lexicon.code.length[units.symbol[early]].astype(int).sum())


def test_counts_are_those_of_all_decisions():
    m = mixing_model
    mixer, _ = random_mixer(LM_TEXTS)
    units = m.Units(m.lowered(chunk_of(LM_TEXTS)), mixer.lexicon, teach=True)
    counts = m.Counts([16] * m.PREDICTORS)
    counts.add(units, mixer.lexicon.code, step=7)
    d = m.Decisions(units, np.arange(len(units.symbol)), mixer.lexicon.code)
    for j, t in enumerate(counts.tables):
        want = np.zeros(2 << 16)
        for cell, bit in zip(d.cells(j, 16).tolist(), d.bit.tolist(), strict=True):
            want[2 * cell + bit] += 1
        assert (t == want).all()
    assert m.log_odds(np.array([0, 0, 9, 0, 0, 9])).tolist() == [0, -41, 41]
    big, most = m.table_bits(10**12, mixer.settings), mixer.settings.most_bits
    assert max(m.table_bits(10**6, mixer.settings)) < max(big) == most and m.table_bits(0, mixer.settings)[0] == 16


def test_codes_are_whole_and_short():
    rng = np.random.default_rng(4)
    for weights in (rng.integers(1, 1000, 300), np.array([1, 1]), 2 ** np.arange(40)):
        length = mixing_model.code_lengths(weights).astype(int)
        bits = mixing_model.canonical(length)
        assert abs((0.5**length).sum() - 1) < 1e-12 and len(set(bits.tolist())) == len(bits) and length.max() < 31
        codes = [f"{b:b}"[1:] for b in bits.tolist()]
        assert [len(c) for c in codes] == length.tolist()
        assert not any(a != b and b.startswith(a) for a in codes[:60] for b in codes[:60])
        share = weights / weights.sum()
        assert (share * length).sum() < -(share * np.log2(share)).sum() + 1


def test_every_byte_and_token_counts(spark):
    """Also those behind the first 20 000 bytes of a text."""
    d = spark.createDataFrame([(bytearray(b"ab " * 10_000 + "Ж".encode() * 50),), (bytearray(b"x AB"),)], "t binary")
    counted = {(r.kind, r.token): r.n for r in mixing_model.token_counts(d).collect()}
    assert [counted[1, b] for b in (0xD0, 0x96, ord("a"), ord("x"))] == [50, 50, 10_001, 1]
    assert counted[0, int(mixing_model.END_TOKEN)] == 2 and sorted(n for (k, t), n in counted.items() if not k) == [1, 1, 2, 10_001]


def test_the_mixture_beats_the_base_on_texts_it_has_not_learnt(spark):
    """The base charges half a count for any new word, whatever its spelling; the model spells it and still needs fewer bits in all."""
    p = mixing_model.score_texts(table(spark, "/root/testdata/sf0.1", "documents")).filter("held_out").agg(F.sum("score").alias("score"), F.sum("base_score").alias("base")).first()
    assert p.score > 0.99 * p.base


def test_base_rules(odd, none, docs):
    for d in (odd, docs):
        got = collections.Counter()
        for r in robust_rules.judge(d).drop("kept", "distance2").collect():
            got[tuple(r)] += 1
        want = collections.Counter()
        for r in d.select("doc_id", "text").collect():
            t, w = r.text or "", words(r.text)
            grams = collections.Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
            inside = {k + j for k in range(len(w) - 4) if grams[tuple(w[k : k + 5])] > 1 for j in range(5)}
            lines = [x for x in t.split("\n") if re.search(WORD, x)]
            want[(r.doc_id, len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(inside), len(w) < 10 or 100 * len(inside) > 20 * len(w))] += 1
        assert got == want
    assert robust_rules.judge(none).count() == 0


def test_outliers_go_and_the_rest_stays(spark):
    rng = np.random.default_rng(8)
    rows = [(i, "a" if i % 3 else "b", i >= 600, *(rng.standard_normal(5) * [0.3, 0.5, 0.05, 0.05, 0.05] + ([0] * 5 if i < 600 else [4, -6, 1, 1, 1]))) for i in range(660)]
    d = spark.createDataFrame([(i, g, True, bool(o), *map(float, x)) for i, g, o, *x in rows], "id int, g string, sound boolean, odd boolean, x0 double, x1 double, x2 double, x3 double, x4 double")
    p = robust_rules.mcd_verdicts(d).toPandas()
    limit = robust_rules.RobustSettings().limit
    assert (p[p.odd].distance2 > limit).all() and (p[~p.odd].distance2 > limit).mean() < 0.01
    x = np.array([r[3:] for r in rows if r[1] == "a"])
    own = x[:400]
    mean, cov = own.mean(axis=0), np.cov(own.T) + np.diag(np.square(robust_rules.RobustSettings().floor))
    plain = np.einsum("ij,jk,ik->i", own - mean, np.linalg.inv(cov), own - mean)
    mine = p[(p.g == "a") & ~p.odd].sort_values("id").distance2.values[:400]
    assert np.corrcoef(plain[: len(mine)], mine)[0, 1] > 0.9


def test_moderate_outliers_go(spark):
    """In a tight group, what is 8 of its deviations off in one statistic goes, though it is less than the floors of old."""
    rng = np.random.default_rng(9)
    x = rng.standard_normal((640, 5)) * [0.06, 0.06, 0.02, 0.03, 0.04]
    for i in range(5):
        x[600 + 8 * i : 608 + 8 * i, i] += 8 * [0.06, 0.06, 0.02, 0.03, 0.04][i]
    d = spark.createDataFrame([(i, "a", True, *map(float, r)) for i, r in enumerate(x)], "id int, g string, sound boolean, x0 double, x1 double, x2 double, x3 double, x4 double")
    p = robust_rules.mcd_verdicts(d).toPandas().sort_values("id").distance2.values > robust_rules.RobustSettings().limit
    assert p[600:].mean() > 0.9 and p[:600].mean() < 0.01


def test_quality_classifier(spark, sf, odd, none):
    labels = table(spark, sf, "labels")
    s = "/root/testdata/sf0.01"
    d, lab = table(spark, s, "documents"), table(spark, s, "labels")
    train = lab.filter("doc_id % 2 = 0")
    p = quality_bayes.score_quality(d, train, F.col("source"), F.col("lang")).withColumnRenamed("quality", "posterior").join(lab.filter("doc_id % 2 = 1"), "doc_id").toPandas()
    assert p[(p.quality == 1) & (p.toxic == 0)].kept.mean() > 0.97 and p[p.quality == 0].kept.mean() < 0.2
    assert quality_bayes.keep_good(odd, labels, F.col("source"), F.col("lang")).columns == odd.columns
    assert quality_bayes.score_quality(odd, labels.limit(0), F.col("source"), F.col("lang")).filter("not kept").count() == 0
    assert quality_bayes.score_quality(none, labels, F.col("source"), F.col("lang")).count() == 0


def test_sparse_sites_shrink(spark):
    rows = [(i, "x" * 30, "big", "p") for i in range(200)] + [(1000, "x" * 30, "small", "p")]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string")
    lab = spark.createDataFrame([(i, int(i % 2), 0) for i in range(200)] + [(1000, 0, 0)], "doc_id long, quality int, toxic int")
    p = quality_bayes.score_quality(d, lab, F.col("source"), F.col("lang")).toPandas().set_index("doc_id")
    assert 0.4 < p.loc[1000, "host_posterior"] <= 0.5 and abs(p.loc[0, "path_posterior"] - 0.5) < 0.05


# ---------------------------------------------------------------- pipeline


def test_pipeline(spark, sf):
    import corpus_pipeline as c
    from snapfold.llm.common import materialize

    docs = table(spark, sf, "documents")
    before, columns = docs.count(), docs.columns
    for name, stage in c.STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf), "test")
        assert docs.columns == columns, name
        assert 0 < docs.count() <= 2 * before, name
    pieces = c.STAGES[-1][1](spark, docs, sf)
    assert pieces.select("doc_id").distinct().count() == docs.select("doc_id").distinct().count()
    assert c.run(spark, sf).count() > 0
