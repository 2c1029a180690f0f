"""Operators on small and awkward inputs, against brute force."""

import hashlib
import math
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from multiproto.llm import bpe, decontam, langid, minhash, pii, quality, rans, sharding, tokencount, topk
from multiproto.llm.common import Scratch, tokenizer_file
from multiproto.llm.wordbpe import WordBpe

ODD = [None, "", "   ", "a", "a<|endoftext|>b", "İSTANBUL ΑΣ Σ", "don't  x\x1cy", "é é", "🎉" * 50, "w" * 5000, "one two three four", "one two three four", " 　\n\t"]
EMPTY = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts, **more):
    return spark.createDataFrame([(i, t, "en", "s", 0) for i, t in enumerate(texts)], EMPTY)


@pytest.fixture(scope="module")
def corpus(spark, sf):
    return [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()] + ODD


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return {n: Tokenizer.from_file(tokenizer_file(n)) for n in ("word_bpe_49k.json", "byte_bpe_50k.json")}


@pytest.mark.parametrize("speculate", [True, False])
def test_word_bpe_equals_the_library(corpus, library, speculate):
    w = WordBpe(tokenizer_file("word_bpe_49k.json"), max_chunks=500, max_words=500, speculate=speculate)
    t = library["word_bpe_49k.json"]
    for lo in range(0, len(corpus), 40):
        for text, got in zip(corpus[lo : lo + 40], w.encode_batch(corpus[lo : lo + 40])):
            ref = t.encode(text or "", add_special_tokens=False).ids
            assert got.tolist() == ref and w.decode(got) == t.decode(ref, skip_special_tokens=False)


def test_renewed_caches_keep_words_and_give_the_same_ids(library):
    w, t = WordBpe(tokenizer_file("word_bpe_49k.json"), max_chunks=40, max_words=30, speculate=False), library["word_bpe_49k.json"]
    texts = [f"Word{'abcdefghij'[i % 10]}. word, WORD! don't. é, é. Σας; {i}. x.. 'tis?" for i in range(60)]
    for rounds in range(3):
        for text, got in zip(texts, [w.encode_batch([x])[0] for x in texts]):
            assert got.tolist() == t.encode(text, add_special_tokens=False).ids
            assert all(w._chunks[k] == v for k, v in w._words.items())
        w._renew()
        assert len(w._words) <= 30 and w._chunks == w._words
        if rounds:
            w.forget()
            assert not w._chunks and not w._words


def test_pair_check_against_merging():
    w = WordBpe(tokenizer_file("word_bpe_49k.json"))
    rng = np.random.default_rng(0)
    a, b = rng.integers(0, 49406, 3000), rng.integers(0, 49406, 3000)
    ok = [not w.tokens[i].endswith("</w>") for i in a]
    a, b = a[ok], b[ok]
    ref = [w.merge(w.tokens[i] + w.tokens[j]) == [i, j] for i, j in zip(a, b)]
    assert w.pairs_hold(a, b).tolist() == ref


def test_digests_and_round_trip(spark, corpus, library):
    t = library["word_bpe_49k.json"]
    df = docs(spark, corpus)
    for r in bpe.digests(df).collect():
        ids = t.encode(corpus[r.doc_id] or "", add_special_tokens=False).ids
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(t.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    both = bpe.decode(bpe.encode(df.limit(5)))
    assert both.columns == [*df.columns, "ids", "decoded"] and both.count() == 5


def test_counts_and_cache(spark, corpus, library, tmp_path):
    t, cache = library["byte_bpe_50k.json"], str(tmp_path / "cache")
    ref = [len(t.encode(x or "", add_special_tokens=False).ids) for x in corpus]
    for part in (corpus[:100], corpus):  # the second call meets stored counts
        got = {r.doc_id: r for r in tokencount.count_tokens(docs(spark, part), cache, Scratch(spark, "t")).collect()}
        assert len(got) == len(part) and all(got[i].n_tokens == ref[i] and got[i].n_bytes == len((x or "").encode()) for i, x in enumerate(part))
    held = spark.read.parquet(cache)
    assert held.count() == held.select("digest").distinct().count() == len({x or "" for x in corpus})
    assert tokencount.count_tokens(docs(spark, []), str(tmp_path / "none"), Scratch(spark, "t")).count() == 0


def test_rans(spark, corpus, library, tmp_path):
    t, path = library["word_bpe_49k.json"], str(tmp_path / "file")
    rans.write(docs(spark, corpus).repartition(3), path)
    start = 0
    for r in rans.read(spark, path).orderBy("doc_id").collect():
        ids = np.array([*t.encode(corpus[r.doc_id] or "", add_special_tokens=False).ids, 1], "<u4")
        assert (r.start, r.n_tokens, r.ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes())) and bytes(r.ids) == ids.tobytes()
        start += len(ids)
    rng = np.random.default_rng(0)
    for n in (1, 129, 70_000):
        ids = np.minimum(rng.zipf(1.4, n), 49_000).astype(np.uint16)
        f = rans.scaled(np.bincount(ids, minlength=49_408))
        table, lanes = rans.Table(rans.pack_table(f)), rans.lanes_for(n)
        s, w, c = rans.encode_block(ids, f, lanes, every=16)
        assert (rans.decode_block(s, w, c, n, lanes, table) == ids).all()
        segments = len(c) // (16 + 8 * lanes) + 1
        assert (np.maximum.reduce([rans.decode_block(s, w, c, n, lanes, table, i) for i in range(segments)]) == ids).all()
    rans.write(docs(spark, []), str(tmp_path / "none"))


def test_sharding(spark):
    texts = ["same"] * 300 + [f"t{i}" * (i % 40 + 1) for i in range(400)] + [None, "", None]
    df = docs(spark, texts).unionByName(docs(spark, ["again"] * 2).withColumn("doc_id", F.lit(5000).cast("long")))
    rows = sharding.shard(df, shards=6, grain=64).collect()
    assert len(rows) == 705
    by: dict = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r)
    assert all(sorted(r.slot for r in v) == list(range(len(v))) for v in by.values())
    group: dict = {}
    for r in rows:
        group.setdefault(r.text_crc32, set()).add(r.shard)
    assert all(len(v) == 1 for v in group.values()) and {r.law for r in rows} == {"bytes"}
    load = [sum(r.size for r in by.get(s, [])) for s in range(6)]
    assert max(load) <= sum(load) / 6 + max(300 * 12, 60 * 400)
    assert sharding.longest_first({"a": 5, "b": 4, "c": 3, "d": 3}, 2) == {"a": 0, "b": 1, "c": 1, "d": 0}
    assert sharding.shard(docs(spark, [])).count() == 0


def test_top_k(spark):
    rng = np.random.default_rng(0)
    rows = [(i, v.tolist()) for i, v in enumerate(rng.normal(size=(120, 8)) * (rng.random((120, 8)) < 0.3))]
    rows += [(200, rows[0][1]), (201, rows[0][1]), (202, None), (203, [1.0, None] + [0.0] * 6), (204, [float("nan")] * 8)]
    e = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got: dict = {}
    for r in topk.top_k(e.filter("vec_id % 20 = 0"), e, "vec_id", "embedding", 5, candidate_rows=50, query_rows=3).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    q = {i: [math.floor(64 * x) for x in v] for i, v in rows if v and all(x is not None and math.isfinite(x) for x in v)}
    for i in q:
        if i % 20 == 0:
            ref = sorted((-sum(a * b for a, b in zip(q[i], q[j])), j) for j in q if j != i)[:5]
            assert sorted(got[i]) == [(n + 1, j, -s) for n, (s, j) in enumerate(ref)]
    assert topk.top_k(e.limit(0), e.limit(0), "vec_id", "embedding").count() == 0


def test_pii(spark):
    plain = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def good(k, v):
        d = re.sub("[^0-9]", "", v)
        s = sum((int(c) * 2 - 9 * (int(c) > 4)) if i % 2 else int(c) for i, c in enumerate(reversed(d)))
        return {"email": True, "ip": k != "ip" or all(int(x) <= 255 for x in v.split(".")), "card": 12 <= len(d) <= 19 and s % 10 == 0, "phone": 9 <= len(d) <= 15}[k]

    texts = [*ODD, "a@b.c_d@e.f x+1.2.3.4.5 é🎉 +1 (555) 555-1234 4111 1111 1111 1111-", "1" * 40000, "a" * 40000 + "@", "x@y.zz..x@y.z-@a.b 1.2.3.999 0001.2.3.4", "4111-1111-1111-1111 4111111111111112 +12345678 +123456789"]
    rng = np.random.default_rng(0)
    texts += ["".join(rng.choice(list("ab1.@+ -()é_%4"), 60)) for _ in range(150)]
    for r in pii.report(pii.detect(docs(spark, texts), Scratch(spark, "t"))).collect():
        t = texts[r.doc_id] or ""
        ref = sorted((m.start(), i, m.end(), k) for i, k in enumerate(plain) for m in re.finditer(plain[k], t) if good(k, m[0]))
        assert r.base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, _, b, k in ref).encode()).hexdigest()
    told = [f"the account holder: user{i}@mail.example.com went away" for i in range(30)] + ["some account holder: jo4#mail9 came", "account holder: nobody came"]
    found = {r.doc_id: r.spans for r in pii.report(pii.detect(docs(spark, told), Scratch(spark, "t"))).collect()}
    assert found[30] == "email:21:30" and found[31] == ""
    masked = {r.doc_id: r.text for r in pii.mask(docs(spark, told + [None]), Scratch(spark, "t")).collect()}
    assert masked[0] == "the account holder: <email> went away" and masked[30] == "some account holder: <email> came" and masked[32] is None
    assert pii.detect(docs(spark, []), Scratch(spark, "t")).count() == 0


def test_pii_patterns_beyond_the_first(spark):
    told = [f"see the user{i}@mail.example.com" for i in range(60)] + ["see the cat"] * 600
    told += [f"account holder: some{i}@mail.example.com went" for i in range(20)] + ["account holder: jo4#mail9 came"]
    told += ["login name: jo4#mail9 x"] + [f"login name: ab{i}#mail9 x" for i in range(1, 3)]
    found = {r.doc_id: r.spans for r in pii.report(pii.detect(docs(spark, told), Scratch(spark, "t"), most_patterns=1)).collect()}
    assert found[680] == "email:16:25" and found[682] == ""


def test_pii_patterns_of_spaced_values(spark):
    told = [f"my own {'x' * 60}: +1 (555) 555-1{i:03d} please" for i in range(30)] + [f"my own {'x' * 60}: 555 123 4567, 2 of"]
    found = {r.doc_id: r.spans for r in pii.report(pii.detect(docs(spark, told), Scratch(spark, "t"))).collect()}
    assert found[30] == "phone:69:81"


def test_near_duplicates(spark):
    rng = np.random.default_rng(1)
    base, texts = [f"w{i}" for i in range(146)], list(ODD)
    for _ in range(80):
        w = list(base)
        for _ in range(rng.integers(0, 6)):
            w[rng.integers(0, 146)] = f"x{rng.integers(0, 10**6)}"
        texts.append(" ".join(w))
    texts += [texts[-1], texts[-1].upper(), "line one two three four five\n" * 30, "line one two three four five\n" * 31]
    packed = [(np.frombuffer(h, "<u8"), np.frombuffer(w, "<u4")) for h, w in minhash.shingle_sets(texts)]
    top = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if len(packed[i][0]) and minhash.similarity(*packed[i], *packed[j]) >= 0.8:
                a, b = top[i], top[j]
                top = [min(a, b) if t in (a, b) else t for t in top]
    got = {r.doc_id: r.class_id for r in minhash.classes(docs(spark, texts), Scratch(spark, "t")).collect()}
    assert [got[i] for i in range(len(texts))] == top
    df = docs(spark, texts)
    kept = sorted(r.doc_id for r in minhash.dedupe(df.unionByName(df.filter("doc_id > 20")), Scratch(spark, "t")).collect())
    assert kept == sorted(set(top))
    assert minhash.classes(docs(spark, []), Scratch(spark, "t")).count() == 0


def test_near_duplicate_columns(spark):
    assert minhash.classes(docs(spark, ["one two three four five six"] * 2), Scratch(spark, "t")).columns == ["doc_id", "node", "class_id"]


def test_signatures_estimate_probability_jaccard():
    rng = np.random.default_rng(2)
    items = rng.integers(1, 1 << 62, 60, dtype=np.uint64)
    wa, wb = rng.integers(0, 4, 60).astype(float), rng.integers(0, 4, 60).astype(float)
    shared = [i for i in range(60) if wa[i] and wb[i]]
    ref = sum(1 / sum(max(wa[e] / wa[i], wb[e] / wb[i]) for e in range(60)) for i in shared)
    doc = np.concatenate([np.zeros((wa > 0).sum(), int), np.ones((wb > 0).sum(), int)])
    sig = minhash.signatures(doc, np.concatenate([items[wa > 0], items[wb > 0]]), np.concatenate([wa[wa > 0], wb[wb > 0]]), 2, 4096)
    assert (sig[0] == sig[1]).mean() == pytest.approx(ref, abs=0.04)


def test_language(spark, sf):
    df = spark.read.parquet(f"{sf}/documents.parquet")
    model = langid.train(df.filter("doc_id % 4 <> 2"))
    out = langid.predict(df, model)
    assert out.columns == [*df.columns, "lang_pred", "score"]
    hits = out.filter("doc_id % 4 = 2").select((F.col("lang") == F.col("lang_pred")).cast("int").alias("ok")).agg(F.avg("ok")).first()[0]
    assert hits > 0.95
    odd = langid.predict(docs(spark, [None, "", "123 !!", "the"]), model).orderBy("doc_id").collect()
    assert [r.lang_pred for r in odd[:3]] == ["und"] * 3 and odd[3].lang_pred != "und" and all(0 <= r.score <= 1 for r in odd)
    assert langid.predict(docs(spark, ["x"]), langid.train(docs(spark, []))).first().lang_pred == "und"


def test_quality(spark):
    sf = "/root/testdata/sf0.01"
    df, lab = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.train(df, lab.filter("doc_id % 5 <> 0"))
    got = quality.score(df, model).join(lab.filter("doc_id % 5 = 0").dropDuplicates(["doc_id"]), "doc_id").select("score", "quality").toPandas()
    hit = ((got.score >= 0.3).astype(int) == got.quality).mean()
    assert hit > 0.9 and got.score.between(0, 1).all()
    assert all(0 <= r.score <= 1 for r in quality.score(docs(spark, ODD), model).collect())
    x, bag = quality.encode_texts(["a b " * 900, "c"])
    small = quality.Attention(x, 4, 3)
    y = np.array([1.0, 0.0])
    grads = small.gradient(x, bag, y, np.ones(2))
    loss = lambda: float(-np.mean(np.log(np.where(y == 1, (p := small.score(x, bag, 2)), 1 - p))))
    for k in ("E", "V", "U", "a", "w"):
        flat, eps = small.p[k].ravel(), 1e-6
        flat[0] += eps
        hi = loss()
        flat[0] -= 2 * eps
        lo = loss()
        flat[0] += eps
        assert (hi - lo) / (2 * eps) == pytest.approx(grads[k].ravel()[0], abs=1e-4)


def test_decontamination(spark):
    sf = "/root/testdata/sf0.01"
    df, bench = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    items = {r.item_id: r.text for r in bench.collect()}
    words = lambda t: re.findall(r"[^\W_]+", t.lower())
    texts = {r.doc_id: " ".join(words(r.text)) for r in df.collect()}
    ref = {(d, i) for i, t in items.items() for d, x in texts.items() if " ".join(words(t)) in x}
    got = {(r.doc_id, r.item_id) for r in decontam.find(df, bench, Scratch(spark, "t")).collect()}
    assert ref <= got and len(got - ref) <= 2
    w = items[0].split()
    para = " ".join(x if i % 5 else "qqqq" for i, x in enumerate(w[:-6])) + " " + " ".join(w[-6:])
    filler = " ".join(f"zz{i}" for i in range(60))
    odd = docs(spark, [filler + " " + para + " " + filler, filler, None, "", items[1].upper()])
    assert {(r.doc_id, r.item_id) for r in decontam.find(odd, bench, Scratch(spark, "t")).collect()} == {(0, 0), (4, 1)}
    assert decontam.clean(odd, bench, Scratch(spark, "t")).count() == 3
    assert decontam.find(odd, bench.limit(0), Scratch(spark, "t")).count() == 0 and decontam.find(docs(spark, []), bench, Scratch(spark, "t")).count() == 0
    a, b = [1, 2, 3, 2, 5], [2, 3, 9, 5, 2]
    assert decontam.common_subsequence(decontam.bits(a), 5, b) == 3


def test_decontamination_tries_every_passage(spark):
    item = [f"key{i}" for i in range(40)]
    other = [f"w{i}" for i in range(40)]
    bench = spark.createDataFrame([(0, " ".join(item)), (1, " ".join(other))], "item_id long, text string")
    filler = [f"zz{i}" for i in range(96)]
    mixed = [w for pair in zip(item, other[::-1]) for w in pair]  # the whole item, amid words of another
    text = " ".join([*item[:16], *item[:16], *filler, *mixed, *filler])  # and, before it, a fragment of a higher cosine
    assert {(r.doc_id, r.item_id) for r in decontam.find(docs(spark, [text]), bench, Scratch(spark, "t")).collect()} == {(0, 0)}


def test_decontamination_keeps_paraphrases_of_rare_words(spark):
    common = [f"c{i}" for i in range(28)]
    rare = lambda i, n: [f"r{i}x{k}" for k in range(n)]
    mix = lambda r: [w for i in range(12) for w in (*common[2 * i : 2 * i + 2], r[i])] + common[24:]
    bench = spark.createDataFrame([(i, " ".join(mix(rare(i, 12)))) for i in range(30)], "item_id long, text string")
    kept = mix([*rare(0, 12)[:1], *rare(99, 11)])  # 29 of 40 words in order, one rare one among them
    filler = " ".join(f"zz{i}" for i in range(60))
    rows = docs(spark, [f"{filler} {' '.join(kept)} {filler}", filler])
    assert (0, 0) in {(r.doc_id, r.item_id) for r in decontam.find(rows, bench, Scratch(spark, "t")).collect()}


def test_pipeline(spark, sf):
    import corpus_pipeline

    seen = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, seen, sf)
        assert out.columns == seen.columns, name
        rows = out.collect()
        seen = spark.createDataFrame(rows, seen.schema)
    out = corpus_pipeline.run(spark, sf)
    assert out.count() == len(rows) > 100 and "doc_id" in out.columns


def test_workers_let_go_of_other_operators_caches(spark):
    """What one stage leaves in a Python worker counts beside the next stage's JVM in an executor's memory."""
    import os

    from multiproto.llm import common, words

    one = docs(spark, ["one two three"] * 3).coalesce(1)

    def look(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([os.getpid()]), pa.array([bpe.coder.cache_info().currsize]), pa.array([len(words._powers[0])])], ["pid", "coders", "powers"])

    seen = lambda own: one.mapInArrow(common.lean(look, own), "pid long, coders long, powers long").collect()
    bpe.digests(one).collect()
    assert {r.coders for r in seen("bpe")} <= {0, 1}
    assert {r.coders for r in seen("other")} == {0}
    minhash.dedupe(one, Scratch(spark, "lean")).collect()
    assert max(r.powers for r in seen("words")) <= 1 << 19
    assert {r.powers for r in seen("other")} == {1}


def test_idle_workers_hold_no_chunks(spark):
    """Spark may keep more workers than an executor has cores, and deals tasks to them in turn."""
    one = docs(spark, ["one two three"] * 3).coalesce(1)

    def look(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([len(bpe.coder(tokenizer_file("word_bpe_49k.json"))._chunks)])], ["chunks"])

    for _ in range(3):
        bpe.digests(one).collect()
        assert {r.chunks for r in one.mapInArrow(look, "chunks long").collect()} == {0}


def test_powers_of_a_very_long_text_are_not_kept():
    from multiproto.llm import words

    before = len(words._powers[0])
    got, ends = words.word_hashes(["word " * 1_000_000])
    assert len(got) == ends[0] == 1_000_000 and len(set(got.tolist())) == 1 and len(words._powers[0]) == before


def test_bounds_leave_out_no_common_subsequence_that_counts():
    rng = np.random.default_rng(4)
    names = [f"w{i}" for i in range(60)]
    texts = [" ".join(rng.choice(names, rng.integers(5, 60))) for _ in range(40)]
    items = decontam.Items([(i, t, "") for i, t in enumerate(texts)])
    x = decontam.Halves([" ".join(rng.choice(names + ["other", "more"] * 20, 400)) + " " + texts[3] for _ in range(3)], items.vocab)
    lo = rng.integers(0, len(x.word) - 60, 500)
    hi, item = lo + rng.integers(1, 60, 500), rng.integers(0, 40, 500)
    whole = decontam.common_lengths(x.word, lo, hi, item, items)
    cut = decontam.common_lengths(x.word, lo, hi, item, items, 0.5)
    n = items.sizes[item]
    assert ((cut == whole) | (cut == 0) & (whole < 0.5 * n)).all() and (cut == 0).sum() > (whole == 0).sum()
    (tile,) = items.tiles(0.7, 0.5)
    i, j = (g.ravel() for g in np.meshgrid(np.arange(x.total), np.arange(40), indexing="ij"))
    held = x.places(tile, 0, x.total, i, j)
    doc = np.searchsorted(x.first, i, "right") - 1
    sizes = np.diff(x.ends, prepend=0)
    begin, mid, size = x.ends[doc] - sizes[doc], (i - x.first[doc]) * decontam.HALF, items.sizes[tile.items[j]]
    lcs = decontam.common_lengths(x.word, begin + np.maximum(0, mid - size), begin + np.minimum(sizes[doc], mid + decontam.PASSAGE + size), tile.items[j], items)
    need = np.ceil(0.5 * size - 1e-9)
    assert (held >= tile.near[j])[lcs >= need].all() and (lcs >= need).any()
