"""Operators against plain twins, the queries' contracts on given rows, and inputs with awkward columns."""

import hashlib
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from multiproto.llm import bpe, common, decontam, langid, minhash, pii, quality, queries, rans, sharding, tokencount
from multiproto.llm.common import Scratch


@pytest.fixture(scope="module")
def given(spark, sf):
    return {r.doc_id: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}


def held(i: int, n: int, value: int) -> bool:
    return zlib.crc32(str(i).encode()) % n == value


def string_grams(text: str) -> set[str]:
    plain = " " + re.sub(r" +", " ", "".join(c if "a" <= c <= "z" or ord(c) > 127 else " " for c in text.lower())) + " "
    return {plain[i : i + n] for n in langid.LENGTHS for i in range(len(plain) - n + 1)}


def test_language_kernel_against_sets(given):
    rows = [r for r in given.values() if r.lang and langid.lettered(r.text)][:60]
    texts, labels = [r.text[:3000] for r in rows], [r.lang for r in rows]
    names, marks = sorted(set(labels)), texts[:12]
    kernel = lambda a, b: np.array([[len(x & y) / np.sqrt(len(x) * len(y)) for y in b] for x in a])
    sets, own = list(map(string_grams, texts)), list(map(string_grams, marks))
    value, vector = np.linalg.eigh(kernel(own, own))
    good = value > 1e-8 * value.max()
    f = kernel(sets, own) @ (vector[:, good] / np.sqrt(value[good]))
    y = np.eye(len(names))[[names.index(v) for v in labels]]
    ref = f @ np.linalg.solve(f.T @ f + 1e-3 * len(texts) * np.eye(f.shape[1]), f.T @ y)
    vocab, m = langid.marks_of([langid.grams(t) for t in marks])
    k = langid.project(texts, vocab, m)
    assert np.abs(k - kernel(sets, own)).max() < 1e-4  # single precision
    w = langid.solve((m.T @ m).astype(float), k.T @ k, k.T @ y, len(texts), 1e-3)
    assert np.abs(langid.project(texts, vocab, m @ w) - ref).max() < 1e-3


def test_language_query(spark, sf, given):
    rows = queries.op5_string_kernel(spark, sf).collect()
    assert {r.doc_id for r in rows} == set(given) and len(rows) == len(given)
    assert all(r.held_out == held(r.doc_id, 4, 2) and 0 <= r.score <= 1 for r in rows)
    known = {r.lang for r in given.values() if r.lang and not held(r.doc_id, 4, 2)}
    assert all(r.lang_pred in known | {"und"} and (r.lang_pred == "und") == (not langid.lettered(given[r.doc_id].text)) for r in rows)
    with pytest.raises(ValueError):
        langid.train(spark.read.parquet(f"{sf}/documents.parquet"), most_labels=1)


def test_quality_query_and_plain_scorer(spark, sf, given):
    rows = queries.op8_attention(spark, sf).collect()
    assert len(rows) == len(given) and all(r.held_out == held(r.doc_id, 5, 0) and r.predicted == int(r.score >= 0.3) for r in rows)
    model = quality.train(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    p, texts = model.p, [r.text for r in given.values()][:40]
    x, bag = quality.encode_texts(texts)
    got = model.score(x, bag, len(texts))
    for i, t in enumerate(texts):  # passage by passage
        hs = [np.maximum(np.clip((v - model.mean) / model.scale, -6, 6) @ p["E"] + p["e"], 0) for v in quality.encode(quality.passages((t or "").encode()))]
        s = np.array([(np.tanh(h @ p["V"]) / (1 + np.exp(-(h @ p["U"])))) @ p["a"] for h in hs])
        a = np.exp(s - s.max()) / np.exp(s - s.max()).sum()
        z = sum(w * h for w, h in zip(a, hs)) @ p["w"] + p["b"][0]
        assert got[i] == pytest.approx(1 / (1 + np.exp(-np.clip(z, -30, 30))), abs=1e-6)


def test_top_k_query(spark, sf):
    v = {r.vec_id: [np.floor(64 * np.float64(x)) for x in r.embedding] for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect() if r.embedding is not None}
    got = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in queries.op6_top_k(spark, sf).collect()}
    ids, m = list(v), np.array(list(v.values()))
    for q in [i for i in ids if i % 20 == 0]:
        s = m @ np.array(v[q])
        ref = sorted((-int(x), i) for x, i in zip(s, ids) if i != q)[:20]
        assert [got[q, n + 1] for n in range(len(ref))] == [(i, -x) for x, i in ref]


def test_sharding_query_and_gap(spark, sf, given):
    rows = queries.op10_longest_first(spark, sf).collect()
    size = {i: len((r.text or "").encode()) + 8 for i, r in given.items()}
    assert all(r.size == size[r.doc_id] and r.text_crc32 == zlib.crc32((given[r.doc_id].text or "").encode()) and 0 <= r.shard < 24 and r.grown_shard is None for r in rows)
    slots: dict = {}
    for r in rows:
        slots.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())
    group: dict = {}
    for i, r in given.items():
        group[r.text or ""] = group.get(r.text or "", 0) + size[i]
    exact = sharding.longest_first(group, 24)  # every group an item of the heap
    load = lambda put: max(np.bincount([s for s, _ in put], [n for _, n in put], 24))
    assert load([(r.shard, r.size) for r in rows]) <= load([(exact[g], n) for g, n in group.items()]) + 24 * sum(size.values()) / 6144


def test_near_duplicates_in_many_blocks(spark, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK", 5)
    monkeypatch.setattr(minhash, "STEP", 2000)
    rng = np.random.default_rng(4)
    base, texts = [f"w{i}" for i in range(120)], []
    for k in range(110):
        w = list(base)
        for _ in range(rng.integers(0, 9)):
            w[rng.integers(0, 120)] = f"x{rng.integers(0, 10**6)}"
        texts.append(" ".join(w) + (" again and again and again and again" * 3 if k % 10 == 0 else ""))
    sets = [(np.frombuffer(h, "<u8"), np.frombuffer(w, "<u4")) for h, w in minhash.shingle_sets(texts)]
    top = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if minhash.similarity(*sets[i], *sets[j]) >= 0.8:
                a, b = top[i], top[j]
                top = [min(a, b) if t in (a, b) else t for t in top]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in minhash.classes(df, Scratch(spark, "t")).collect()}
    assert len(set(top)) > 1 and [got[i] for i in range(len(texts))] == top


def test_cells_against_all_pairs():
    rng = np.random.default_rng(5)
    rows, first = [], list(range(0, 400))
    for n in range(40):
        h = np.unique(rng.choice(first[: 60 + n % 3 * 10], 50)).astype("<u8")
        w = rng.integers(1, 3, len(h)).astype("<u4") if n % 4 == 0 else np.zeros(0, "<u4")
        rows.append((n // 20, n % 2 if n < 20 else 0, bytes([n % 7]), h.tobytes(), w.tobytes()))
    for similar in (0.4, 0.5, 0.6):
        ref = set()
        for a in rows:
            for b in rows:
                sides = {r[1] for r in rows if r[0] == a[0]}
                if a[0] == b[0] and a[2] < b[2] and (len(sides) == 1 or a[1] != b[1]):
                    if minhash.similarity(np.frombuffer(a[3], "<u8"), np.frombuffer(a[4], "<u4"), np.frombuffer(b[3], "<u8"), np.frombuffer(b[4], "<u4")) >= similar - 1e-12:
                        ref.add((a[2], b[2]))

        def groups(pairs):
            top = {bytes([i]): i for i in range(7)}
            for a, b in pairs:
                lo, hi = sorted((top[a], top[b]))
                top = {k: lo if v == hi else v for k, v in top.items()}
            return top

        assert groups(minhash.Cells(rows).links(similar)) == groups(ref)


def test_decontamination_against_exhaustive_search(spark):
    rng = np.random.default_rng(6)
    vocab = [f"v{i}" for i in range(400)]
    items = [list(rng.choice(vocab, rng.integers(12, 90))) for _ in range(25)]  # some over 64 words
    texts = []
    for k in range(60):
        text = list(rng.choice(vocab, rng.integers(20, 300)))
        if k % 2:
            own = [w if rng.random() > 0.04 * (k % 12) else "zz" for w in items[k % 25]]
            at = rng.integers(0, len(text))
            text[at:at] = own
        texts.append(text)
    ref = set()
    for d, text in enumerate(texts):
        for i, item in enumerate(items):
            n, mask = len(item), decontam.bits(item)
            width = n + n // 2
            best = max(decontam.common_subsequence(mask, n, text[k : k + width]) for k in range(max(1, len(text) - width + 1)))
            if best >= 0.75 * n:  # clearly over the threshold of 0.7 in some stretch
                ref.add((d, i))
    df = spark.createDataFrame([(d, " ".join(t)) for d, t in enumerate(texts)], "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(items)], "item_id long, text string")
    got = {(r.doc_id, r.item_id): r for r in decontam.find(df, bench, Scratch(spark, "t")).collect()}
    assert len(ref) > 10 and ref <= set(got) and all(r.lcs >= 0.5 for r in got.values())


ODD = ["__id", "__at", "__text", "held_id", "node_of", "id_of", "rows_kept", "plain", "base", "more", "put", "raw_ip", "cue", "w", "node", "key", "label", "TEXT_"]


def test_columns_of_any_name_null_ids_and_long_texts(spark, sf):
    long = " ".join(f"w{i % 997} jo{i}@mail.example.com" if i % 5000 == 0 else f"w{i % 991}" for i in range(160_000))  # about a megabyte
    texts = ["the cat sat on the mat with one@mail.example.com"] * 2 + [None, "", long, "what is this " * 30]
    ids = [1, 1, 2, 3, None, None]
    df = spark.createDataFrame([(i, t, *["x"] * len(ODD)) for i, t in zip(ids, texts)], "doc_id long, text string, " + ", ".join(f"`{c}` string" for c in ODD))
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    kept = minhash.dedupe(df, Scratch(spark, "t"))
    assert kept.columns == df.columns and kept.count() == 5 and all(r["__at"] == "x" for r in kept.collect())
    clean = decontam.clean(df, bench, Scratch(spark, "t"))
    assert clean.columns == df.columns and clean.count() == 6
    masked = pii.mask(df, Scratch(spark, "t")).collect()
    assert len(masked) == 6 and all(r["base"] == "x" for r in masked) and sum((r.text or "").count("<email>") for r in masked) == 34
    found = pii.report(pii.detect(df, Scratch(spark, "t"))).collect()
    assert sorted((r.doc_id or 0, r.n_email) for r in found) == [(0, 0), (0, 32), (1, 1), (1, 1), (2, 0), (3, 0)] and all(r.n_spans == r.n_email for r in found)
    model = langid.train(spark.read.parquet(f"{sf}/documents.parquet"))
    assert langid.predict(df, model).columns == [*df.columns, "lang_pred", "score"] and langid.predict(df, model).count() == 6
    assert quality.score(df, 0.5).columns == [*df.columns, "score"] and bpe.encode(df).count() == 6
    assert sharding.shard(df, shards=2).count() == 6
    scratch = Scratch(spark, "t")
    assert tokencount.count_tokens(df, f"{scratch.path}/cache", scratch).count() == 6
    rans.write(df, f"{scratch.path}/file")
    back = rans.read(spark, f"{scratch.path}/file").orderBy("start").collect()
    assert [r.doc_id for r in back] == [None, None, 1, 1, 2, 3] and back[0].start == 0
    scratch.release()


def test_secrets_are_added_spans(spark):
    key = hashlib.sha1(b"x").hexdigest()
    rows = [(1, f'a token = "{key}" b'), (2, "deadbeef" * 3), (3, key.upper()), (4, "a" * 40)]
    got = {r.doc_id: r for r in pii.report(pii.detect(spark.createDataFrame(rows, "doc_id long, text string"), Scratch(spark, "t"))).collect()}
    assert got[1].spans == f"secret:11:{11 + 40}" and got[1].n_spans == 1 and got[1].base_sha256 == hashlib.sha256(b"").hexdigest()
    assert all(got[i].n_spans == 0 for i in (2, 3, 4))


def test_scratch_lives_until_released(spark):
    one = Scratch(spark, "t")
    rows = one.table(spark.range(5), "r").filter("id > 2")  # the written table's own frame is gone here
    Scratch(spark, "t").table(spark.range(1), "other")
    assert rows.count() == 2 and one.path in common._open
    one.release()
    assert one.path not in common._open
    with Scratch(spark, "t") as two:
        assert two.table(spark.range(3), "r").count() == 3
    assert two.path not in common._open


def test_one_cache_serves_a_second_fill(spark, given):
    scratch = Scratch(spark, "t")
    df = spark.createDataFrame([(i, r.text) for i, r in given.items()], "doc_id long, text string")
    assert tokencount.fill(df, f"{scratch.path}/cache") and not tokencount.fill(df, f"{scratch.path}/cache")
    assert tokencount.fill(df.unionByName(spark.createDataFrame([(-1, "a new text")], df.schema)), f"{scratch.path}/cache")
    scratch.release()
