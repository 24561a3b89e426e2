"""The ten operators against brute force, and their edge cases."""

import collections
import hashlib
import math
import random
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from netcorr.llm import mixing, ppm, sentencepieces, simhash, substring, topk, toxicity, vectors, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, chunk int, word string, hash int"


def words(t):
    return (t or "").encode().split()


@pytest.fixture(scope="module")
def texts():
    """Ordinary, null, empty, very long, repeated and near texts."""
    rnd = random.Random(5)
    vocab = [f"w{k}" for k in range(300)] + ["é", "naïve", "日本", "Ünder"]
    passage = " ".join(rnd.choice(vocab) for _ in range(60))
    out = [None, "", " \t\n ", "one", "one two three", "a  b   c", "x" * 3000]
    for k in range(40):
        out.append(" ".join(rnd.choice(vocab) for _ in range(rnd.randint(1, 200))) + (" " + passage if k % 7 == 0 else ""))
    out += [out[10], out[10], out[12].upper(), " ".join(rnd.choice(vocab) for _ in range(20_000)), passage + " " + passage]
    return out


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(k, t, ["en", "fr", None][k % 3], ["s1", "s2", "hot", "hot", None][k % 5], None, 1, "c", 2) for k, t in enumerate(texts)]
    rows += [rows[10], (None, "no id here", None, None, None, 1, None, None)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def components(ids, linked):
    label = {i: i for i in ids}

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            if linked(a, b):
                x, y = find(ids[a]), find(ids[b])
                label[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_sentencepiece(spark, docs, empty):
    table = sentencepieces.table_of(sentencepieces.default_model())
    assert table.exact
    rnd = random.Random(1)
    for _ in range(3000):
        t = "".join(rnd.choice(" a b ▁é\n\t\x00　<s></s>😀zq́ﬁ0") for _ in range(rnd.randint(0, 14)))
        ids = table.sp.encode(t)
        assert table.encode(t) == (np.array(ids, "<u4").tobytes(), table.sp.decode([1, *ids, 2]))
    encoded = sentencepieces.encode(docs).cache()
    assert encoded.columns == [*docs.columns, "ids"] and encoded.count() == docs.count()
    for r in sentencepieces.decode(encoded).collect():
        assert r["ids"] == [1, *table.sp.encode(r["text"] or ""), 2] and r["decoded"] == (r["text"] or "")
    want = collections.Counter()
    for r in docs.collect():
        ids = [1, *table.sp.encode(r["text"] or ""), 2]
        want[r["doc_id"], len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(table.sp.decode(ids).encode()).hexdigest()] += 1
    assert collections.Counter(map(tuple, sentencepieces.round_trip(docs).collect())) == want
    assert sentencepieces.round_trip(empty).count() == 0
    assert sentencepieces.encode(empty).count() == 0


def test_topk(spark):
    rnd = np.random.default_rng(3)
    code = rnd.integers(-(2**63), 2**63, 300)
    code[50:120] = code[50]
    code[121:130] = code[50] ^ (1 << np.arange(9))
    rows = [(int(i), int(c)) for i, c in enumerate(code)] + [(7, int(code[7]))]
    codes = spark.createDataFrame(rows, "id long, code long")
    got = collections.defaultdict(list)
    for r in topk.search(codes, codes.where("id % 20 = 0"), 5).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["distance"], r["id"]))
    u = code.view(np.uint64)
    for q in range(0, 300, 20):
        assert got[q] == sorted((int(np.bitwise_count(u[q] ^ u[j])), j) for j in range(300) if j != q)[:5]
    assert topk.search(codes.limit(0), codes, 5).count() == 0 and topk.search(codes, codes.limit(0), 5).count() == 0
    v = spark.createDataFrame([(1, [1.0, -1.0, 0.0]), (2, None), (3, [None, 1.0]), (4, [float("nan")]), (None, [1.0])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in topk.sign_codes(v).collect()] == [(1, 4)]


def coders_of(rows, learned, by):
    """A coder for each value of ``by``, taught by the learned rows, and the rows and tokens of each."""
    coders, counts, n_rows = {}, collections.defaultdict(collections.Counter), collections.Counter()
    for r in rows:
        if learned(r):
            coder = coders.setdefault(by(r), ppm.AdaptiveCoder())
            for step in coder.steps((r.text or "").encode()):
                coder.learn(*step)
            counts[by(r)].update([*words((r.text or "").encode().lower().decode()), b"\n"])
            n_rows[by(r)] += 1
    return coders, counts, n_rows


def expected_score(text, coder, c, memory=0.3, warm=30):
    """log10 probability of a text: bytes, whole tokens and the document's memory, token by token."""
    t, d, total, spelled, place, seen, out = sum(c.values()), len(c), 0.0, 0.0, 0, collections.Counter(), b""
    for context, symbol in coder.steps(text):
        spelled -= coder.price(context, symbol)
        out += bytes([symbol])
        if symbol in (0x20, 0x0A):
            token = out[:-1] if symbol == 0x20 else b"\n"
            share = memory * place / (place + warm)
            escaped = math.log10(d / 2 / t) + spelled
            direct = (1 - share) * max(0, 2 * c[token] - 1) / 2 / t + share * seen[token] / max(place, 1)
            total += math.log10(direct + (1 - share) * 10**escaped) if escaped > -290 or direct else escaped + math.log10(1 - share)
            seen[token] += 1
            place, spelled, out = place + 1, 0.0, b""
    return total


@pytest.mark.parametrize("chunk", [8 << 20, 3000])
def test_lm_scores(spark, docs, empty, monkeypatch, chunk):
    if chunk < 8 << 20:
        for name, value in (("CHUNK_BYTES", chunk), ("RANGE_BYTES", 700), ("CHUNKS_A_SALT", 3)):
            monkeypatch.setattr(ppm, name, value)
    training = F.col("doc_id") % 4 != 1
    rows = ppm.lm_scores(docs, training, by="lang").collect()
    local = docs.collect()
    coders, by, n_rows = coders_of(local, lambda r: r.doc_id is not None and r.doc_id % 4 != 1, lambda r: r.lang)
    known = sum(by.values(), collections.Counter())
    n, v = sum(known.values()), len(known)
    want = collections.defaultdict(list)
    for r in local:
        text = (r.text or "").encode()
        tokens = [*words(text.lower().decode()), b"\n"]
        each = [math.log10(n_rows[x] / sum(n_rows.values())) + expected_score(text, coders[x], by[x]) for x in by]
        score = max(each) + math.log10(sum(10 ** (e - max(each)) for e in each))
        base = sum(math.log10((known[w] + 1) / (n + v + 1)) for w in tokens)
        want[r.doc_id].append((len(tokens), sum(w in known for w in tokens), base, score))
    assert len(rows) == len(local)
    for r in rows:
        assert r["train_tokens"] == n and r["held_out"] == (r["doc_id"] is None or r["doc_id"] % 4 == 1)
        assert any((r["n_tokens"], r["n_known"]) == x[:2] and r["base_score"] == pytest.approx(x[2], abs=1e-4) and r["score"] == pytest.approx(x[3], abs=1e-5 * len(docs.columns) * max(1, x[0])) for x in want[r["doc_id"]])
    assert ppm.lm_scores(empty, training).count() == 0
    none = ppm.lm_scores(docs.limit(3), F.lit(False)).collect()
    assert len(none) == 3 and all(r["n_known"] == 0 for r in none)


@pytest.mark.parametrize("scale", ["sf0.01", "sf0.1"])
def test_lm_scores_beat_the_base_on_held_out_texts(spark, scale):
    score, base = ppm.op3_lm_scoring(spark, f"/root/testdata/{scale}").where("held_out").agg(F.sum("score"), F.sum("base_score")).first()
    assert score > 0.99 * base


def test_contexts_run_across_tokens():
    lines = [ppm.stream(t) for t in (b"one two", b"", b"a", b"The  end")]
    buf = np.frombuffer(b"".join(lines), np.uint8)
    starts = np.cumsum([0, *map(len, lines[:-1])])
    want = [int.from_bytes(c + bytes([x]), "big") for t in (b"one two", b"", b"a", b"The  end") for c, x in ppm.AdaptiveCoder().steps(t)]
    assert ppm.symbol_keys(buf, starts, 0, len(buf)).tolist() == want
    assert [k for lo in range(0, len(buf), 3) for k in ppm.symbol_keys(buf, starts, lo, min(len(buf), lo + 3)).tolist()] == want


def test_adaptive_coder_is_a_distribution(spark):
    coder = ppm.AdaptiveCoder(3)
    for w in (b"banana bandana", b"ban", b"an ban"):
        coder.code(w)
    alphabet = [x for x in range(256) if x not in (0x09, 0x0B, 0x0C, 0x0D)]
    for context in (b"ban", b"   ", b"xyz", b"ana", b"n b"):
        assert sum(10 ** -coder.price(context, s) for s in alphabet) == pytest.approx(1, abs=1e-9)
    d = spark.createDataFrame([(1, "aa aa aa aa aa aa"), (2, None)], "doc_id long, text string")
    rows = {r["doc_id"]: r for r in ppm.adaptive_scores(d).collect()}
    assert rows[1]["n_tokens"] == 7 and rows[2]["n_tokens"] == 1 and rows[2]["score"] == pytest.approx(-math.log10(252))


@pytest.mark.parametrize("chunk", [8 << 20, 3000])
def test_language_ids_against_the_trie_coder(spark, docs, empty, monkeypatch, chunk):
    if chunk < 8 << 20:
        for name, value in (("CHUNK_BYTES", chunk), ("RANGE_BYTES", 700), ("CHUNKS_A_SALT", 3)):
            monkeypatch.setattr(ppm, name, value)
    learned = F.col("doc_id") % 3 != 1
    clashing = docs.withColumn("k", F.lit("x")).withColumn("flags", F.lit(1)).withColumn("lang", F.when(F.col("doc_id") % 2 == 0, "fr").when(F.col("doc_id") % 5 != 0, F.col("lang")))
    local = clashing.collect()
    coders, _, _ = coders_of(local, lambda r: r.doc_id is not None and r.doc_id % 3 != 1 and r.lang is not None, lambda r: r.lang)
    want = collections.Counter()
    for r in local:
        costs = {x: coders[x].code((r.text or "").encode(), learn=False) for x in sorted(coders)}
        best = min(costs, key=costs.get)
        letters = any(map(str.isalpha, r.text or ""))
        score = 1 / sum(10 ** max(-300, costs[best] - c) for c in costs.values()) if letters else 0.0
        want[r.doc_id, best if letters else "und", round(score, 2)] += 1
    got = collections.Counter((r["doc_id"], r["lang_pred"], round(r["score"], 2)) for r in ppm.language_ids(clashing, learned).collect())
    assert got == want and len({k[1] for k in want}) == 3
    assert ppm.language_ids(empty, learned).count() == 0


def test_language_ids(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    extra = spark.createDataFrame([(10**6, None, "en"), (10**6 + 1, "12 34 !!", "en"), (10**6 + 2, "", None)], "doc_id long, text string, lang string")
    all_docs = docs.select("doc_id", "text", "lang").unionByName(extra)
    held = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    rows = {r["doc_id"]: r for r in ppm.language_ids(all_docs, ~held).collect()}
    truth = {r["doc_id"]: r["lang"] for r in docs.collect()}
    out = [i for i in truth if rows[i]["held_out"]]
    assert np.mean([rows[i]["lang_pred"] == truth[i] for i in out]) > 0.95
    assert all(rows[10**6 + k]["lang_pred"] == "und" for k in range(3)) and all(0 <= r["score"] <= 1 for r in rows.values())
    assert [r["lang_pred"] for r in ppm.language_ids(all_docs.limit(2), F.lit(False)).collect()] == ["und", "und"]
    assert all(rows[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) for i in truth)


def test_mixing(spark, docs, empty):
    rows = mixing.mix(docs).collect()
    local = docs.collect()
    assert len(rows) == len(local)
    source = {r.doc_id: r.source for r in local}
    size = collections.Counter()
    for r in local:
        size[r.source] += len(words(r.text))
    names = sorted([s for s in size if s is not None]) + [None]
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    target, open_, left = {}, set(names), float(sum(size.values()))
    while open_:
        level = left / sum(weight[s] for s in open_)
        over = [s for s in open_ if level * weight[s] > 3 * size[s]]
        for s in over or list(open_):
            target[s] = 3.0 * size[s] if over else level * weight[s]
            left -= target[s] if over else 0
            open_.discard(s)
    got, largest = collections.Counter(), collections.Counter()
    for r in rows:
        s = source[r["doc_id"]]
        assert r["target"] == pytest.approx(target[s]) and r["source_size"] == size[s] and r["taken"] <= 3 * r["size"]
        got[s] += r["taken"]
        largest[s] = max(largest[s], r["size"])
    assert all(abs(got[s] - target[s]) <= largest[s] for s in names)
    assert sorted(map(str, mixing.mix(docs).collect())) == sorted(map(str, rows))
    many = mixing.mixed(docs)
    assert many.columns == docs.columns and many.count() == sum(r["copies"] for r in rows)
    assert mixing.mix(empty).count() == 0 and mixing.mixed(empty).count() == 0


def rank_and_take(rows, copies, target, seed=11):
    """Copies of each row of a source by the definition: whole parts, then the first by random odds over inclusion odds."""
    sure = [int(c // 1) for c in copies]
    order = []
    for k, ((u, tie, place), c) in enumerate(zip(rows["rank"], copies)):
        p = c - c // 1
        if p > 0:
            order.append(((u / (1 - u)) / (p / (1 - p)), tie, place, k))
    left = target - sum(n * z for n, z in zip(sure, rows["size"]))
    upto = 0
    for *_, k in sorted(order):
        upto += rows["size"][k]
        if upto - rows["size"][k] / 2 <= left:
            sure[k] += 1
        if upto >= left:
            break
    return sure


@pytest.mark.parametrize("weight", [None, "heft"])
def test_mixing_ranks(spark, docs, weight):
    heavy = docs.withColumn("heft", F.when(F.col("doc_id") % 6 == 0, 0.0).otherwise(F.pmod("doc_id", F.lit(4)) + 0.5)).withColumn("w", F.lit("clash")).withColumn("place", F.lit(None).cast("int"))
    ranked = mixing._sized(heavy, weight).withColumn("u", (F.shiftrightunsigned(F.xxhash64("doc_id", F.lit(11)), 11).cast("double") + 0.5) / F.lit(float(2**53))).collect()
    got = collections.defaultdict(list)
    for r in mixing.mix(heavy, weight=weight).collect():
        got[r["doc_id"]].append((r["copies"], r["target"]))
    for name in {r["name"] for r in ranked}:
        own = [r for r in ranked if r["name"] == name]
        target = got[own[0]["doc_id"]][0][1] if name is not None else next(t for i, v in got.items() for c, t in v if i == own[0]["doc_id"])
        mass = sum(r["size"] * r["w"] for r in own)
        copies = [min(3.0, target / mass * r["w"]) if mass else 0.0 for r in own]
        want = rank_and_take({"rank": [(r["u"], r["tie"], r["place"]) for r in own], "size": [r["size"] for r in own]}, copies, target)
        told = collections.defaultdict(list)
        for r, c in zip(own, want):
            told[r["doc_id"]].append(c)
        assert all(sorted(c for c, _ in got[i]) == sorted(v) for i, v in told.items())


def test_mixing_meets_its_target_where_ids_tie(spark):
    for tied in ("lit(7)", "null"):
        rows = spark.range(2000).select(
            (F.lit(7) if tied == "lit(7)" else F.lit(None)).cast("long").alias("doc_id"),
            F.when(F.col("id") < 1000, F.lit("a b c d")).otherwise(F.concat_ws(" ", F.lit("x y z"), F.col("id").cast("string"))).alias("text"),
            F.when(F.col("id") < 1000, "s1").otherwise("s2").alias("source"),
        )
        for weights in ((5.0, 3.0), (3.0, 5.0)):
            out = {r["target"]: r["taken"] for r in mixing.mix(rows, weights=weights).groupBy("target").agg(F.sum("taken").alias("taken")).collect()}
            assert len(out) == 2 and all(abs(taken - target) <= 4 for target, taken in out.items())


def test_mixing_is_native(spark, docs):
    plan = mixing.mixed(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_warc(spark, tmp_path):
    big = "<p>é</p>" * 40
    rows = [(5, "http://a/\r\nx", big, 1), (3, None, big, 1), (9, "http://b", "short", 1), (4, "http://b", "short", 1), (7, "u", None, 1), (1, "u", big + "!", 1), (None, "u", big, 1), (3, None, big, 1), (8, "u", "z" * 700_000, 1)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, frame int").repartition(2)
    index, folder = warc.archive(pages, str(tmp_path / "w"))
    got = warc.read_records(index, folder, payloads=True).collect()
    assert len(got) == len(rows)
    for r in got:
        html = next(h or "" for p, _, h, _ in rows if p == r["page_id"]).encode()
        assert r["payload_bytes"] == len(html) and r["payload_digest"] == hashlib.sha256(html).hexdigest()
        revisit = html.decode() == big and r["page_id"] != 3
        assert (r["record_type"], r["refers_to"]) == (("revisit", 3) if revisit else ("response", None))
        assert r["payload"] == (b"" if revisit else html)
    # Every frame can be opened alone, and the whole is a valid Zstandard stream.
    import io

    import zstandard

    for path in (tmp_path / "w").glob("*.zst"):
        whole = zstandard.ZstdDecompressor().stream_reader(io.BytesIO(path.read_bytes()), read_across_frames=True).read()
        assert whole.startswith(b"WARC/1.1\r\nWARC-Type: warcinfo") and whole.count(b"WARC/1.1\r\n") >= 2
    none, where = warc.archive(pages.limit(0), str(tmp_path / "none"))
    assert warc.read_records(none, where).count() == 0


def test_vectors(spark, monkeypatch):
    monkeypatch.setattr(vectors, "LEAF", 8)
    monkeypatch.setattr(vectors, "BLOCK", 16)
    rnd = np.random.default_rng(0)
    base = rnd.standard_normal((40, 16))
    v = [*base, *(base[0] + 0.02 * rnd.standard_normal((40, 16))), *(base[1] * s for s in (2, 3)), base[2], base[2], *(base[5] + 0.02 * rnd.standard_normal((3, 16)))]
    v = [x.astype(np.float32).tolist() for x in v]
    label = [k % 2 if k >= 82 else 0 for k in range(len(v))]
    rows = [(k, x, y) for k, (x, y) in enumerate(zip(v, label))]
    odd = [(500, None, 0), (501, [0.0] * 16, 0), (502, [float("nan")] * 16, 0), (503, v[0], None), (504, [None] * 16, 0)]
    df = spark.createDataFrame([(*r, 1.0) for r in rows + odd], "vec_id long, embedding array<float>, label int, sim double")
    got = {r["vec_id"]: r for r in vectors.cosine_links(df).collect()}
    m = np.array(v, np.float64)
    m /= np.linalg.norm(m, axis=1, keepdims=True)
    near = (m @ m.T >= 0.98) & (np.array(label)[:, None] == np.array(label)[None, :])
    want = components(list(range(len(v))), lambda a, b: near[a, b])
    for k in range(len(v)):
        assert got[k]["n_links"] == near[k].sum() - 1 and got[k]["component_id"] == want[k] and got[k]["kept"] == (want[k] == k)
    assert all(got[k]["n_links"] == 0 and got[k]["kept"] for k in range(500, 505))
    assert vectors.cosine_links(df.limit(0)).count() == 0


def test_vectors_across_saturated_clusters(spark, monkeypatch):
    rnd = np.random.default_rng(1)
    one = np.ones(64)
    side = np.where(np.arange(64) % 2, 1.0, -1.0)
    v = np.concatenate([one + 0.075 * k * side + 0.004 * rnd.standard_normal((12, 64)) for k in (-1, 1)])
    m = v / np.linalg.norm(v, axis=1, keepdims=True)
    cos = m @ m.T
    assert cos[:12, 12:].min() > 0.98 and cos[:12, 12:].max() < min(cos[:12, :12].min(), cos[12:, 12:].min())
    df = spark.createDataFrame([(k, x.tolist(), 0) for k, x in enumerate(v)], "vec_id long, embedding array<double>, label int")
    for block, widest in ((vectors.BLOCK, vectors.WIDEST), (5, 12)):
        monkeypatch.setattr(vectors, "BLOCK", block)
        monkeypatch.setattr(vectors, "WIDEST", widest)
        got = vectors.cosine_links(df).collect()
        assert len(got) == 24 and all(r["n_links"] == 23 and r["component_id"] == 0 and r["audited_recall"] == 1.0 for r in got)


def test_vectors_in_a_narrow_cone(spark, monkeypatch):
    rnd = np.random.default_rng(2)
    far = 2.0 * np.ones(32) + rnd.standard_normal((1500, 32))
    v = np.concatenate([far, far[:6] + 0.01 * rnd.standard_normal((6, 32))])
    m = v / np.linalg.norm(v, axis=1, keepdims=True)
    want = (m @ m.T >= 0.98).sum(axis=1) - 1
    assert 0 < (want > 0).sum() < 40
    df = spark.createDataFrame([(k, x.tolist(), 0) for k, x in enumerate(v)], "vec_id long, embedding array<double>, label int")
    monkeypatch.setattr(vectors, "AUDITED", 5)
    got = {r["vec_id"]: r for r in vectors.cosine_links(df).collect()}
    assert [got[k]["n_links"] for k in range(len(v))] == want.tolist() and got[0]["audited_recall"] == 1.0
    # Counts that miss links are told, however few nodes have any.
    reps = df.select(F.col("vec_id").alias("rid"), "label", F.col("embedding").alias("vec"), F.lit(1).cast("long").alias("count"))
    short = spark.createDataFrame([(k, int(n) - (k == 0)) for k, n in enumerate(want.tolist()) if n], "rid long, n long")
    monkeypatch.setattr(vectors, "AUDITED", 50)
    assert vectors.audit(reps, short, 0.98) < 1.0


def test_vectors_of_several_lengths_and_shared_ids(spark):
    rows = [(1, [1.0, 0.0], 0, 5, 6), (2, [1.0, 0.0, 0.0, 0.0], 1, 5, 6), (3, [1.0, 0.001], 0, 5, 6), (4, [1.0, 0.002, 0.0], 0, 5, 6), (5, [1.0, 0.001, 0.0], 0, 5, 6)]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int, count long, rid long").coalesce(1)
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in vectors.cosine_links(d).collect()}
    assert got == {1: (1, 1), 2: (0, 2), 3: (1, 1), 4: (1, 4), 5: (1, 4)}
    twice = spark.createDataFrame([(7, [1.0, 0.0], 0), (7, [0.0, 1.0], 0), (8, [0.0, 2.0], 0), (9, [1.0, 0.0], 0), (9, [0.001, 1.0], 0)], "vec_id long, embedding array<double>, label int")
    assert sorted(tuple(r)[:3] for r in vectors.cosine_links(twice).collect()) == [(7, 1, 7), (7, 2, 7), (8, 2, 7), (9, 1, 7), (9, 2, 7)]


def test_dense_groups_meet_sparse_neighbours(spark, monkeypatch):
    monkeypatch.setattr(vectors, "LIST", 4)
    monkeypatch.setattr(vectors, "WIDEST", 8)
    monkeypatch.setattr(vectors, "BLOCK", 40)
    rnd = np.random.default_rng(8)
    base = rnd.standard_normal((60, 24))
    v = np.concatenate([base, *(base[k] + 0.03 * rnd.standard_normal((n, 24)) for k, n in ((0, 50), (1, 30), (2, 3), (3, 9)))])
    m = v / np.linalg.norm(v, axis=1, keepdims=True)
    near = m @ m.T >= 0.98
    df = spark.createDataFrame([(k, x.tolist(), 0) for k, x in enumerate(v)], "vec_id long, embedding array<double>, label int")
    got = {r["vec_id"]: r for r in vectors.cosine_links(df).collect()}
    want = components(list(range(len(v))), lambda a, b: near[a, b])
    assert all(got[k]["n_links"] == near[k].sum() - 1 and got[k]["component_id"] == want[k] for k in range(len(v)))


def test_simhash(spark, docs, empty):
    rows = simhash.simhash_components(docs).collect()
    local = [r for r in docs.collect() if r.doc_id is not None]
    assert len(rows) == len(local)

    def fingerprint(t):
        w = words((t or "").encode().lower().decode())
        h = [xxhash.xxh64_intdigest(b" ".join(w[k : k + 4]), 42) for k in range(max(1, len(w) - 3))] if w else []
        return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))

    fp = {r.doc_id: fingerprint(r.text) for r in local}
    assert all(r["fp"] % 2**64 == fp[r["doc_id"]] for r in rows)
    ids = sorted(fp)
    want = components(ids, lambda a, b: (fp[ids[a]] ^ fp[ids[b]]).bit_count() <= 4)
    assert all(r["component_id"] == want[r["doc_id"]] for r in rows)
    kept = simhash.one_of_each_group(docs)
    assert kept.columns == docs.columns
    assert sorted(r["doc_id"] for r in kept.collect() if r["doc_id"] is not None) == sorted({want[i] for i in ids}) and kept.where("doc_id is null").count() == 1
    assert simhash.simhash_components(empty).count() == 0
    told = {r["doc_id"]: r["fingerprint"] for r in simhash.hex_components(docs).collect()}
    assert told == {i: f"{fp[i]:016x}" for i in ids}
    mapped = kept.withColumn("extra", F.create_map(F.lit("a"), F.lit(1))).withColumn("fp", F.lit("clash")).withColumn("r", F.lit(1))
    twice = mapped.unionByName(mapped)
    again = simhash.one_of_each_group(twice)
    assert again.columns == twice.columns and again.where("doc_id is not null").count() == kept.where("doc_id is not null").count()


def test_trie_walk_finds_every_component():
    rnd = np.random.default_rng(1)
    for trial in range(20):
        base = rnd.integers(0, 2**52, 30, dtype=np.uint64)
        near = [b ^ np.uint64(sum(1 << int(k) for k in rnd.choice(52, rnd.integers(0, 6), replace=False))) for b in base for _ in range(6)]
        prints = np.unique(np.concatenate([base, near]))
        label = simhash.trie_forest(prints, np.zeros(len(prints), np.int64), 12, 4)
        want = components(list(range(len(prints))), lambda a, b: int(prints[a] ^ prints[b]).bit_count() <= 4)
        assert {i: want[i] for i in range(len(prints))} == {i: int(label[i]) for i in range(len(prints))}, trial


@pytest.mark.parametrize("chunk,depth", [(4 << 20, 2), (2000, 1), (2000, 3)])
def test_substring(spark, docs, empty, monkeypatch, chunk, depth):
    monkeypatch.setattr(substring, "CHUNK_BYTES", chunk)
    local = docs.collect()
    count = collections.Counter()
    for r in local:
        w = words(r.text)
        count.update(b" ".join(w[k : k + 35]) for k in range(len(w) - 34))
    want = collections.Counter()
    for r in local:
        w = words(r.text)
        gone = [False] * len(w)
        for k in range(len(w) - 34):
            if count[b" ".join(w[k : k + 35])] > 1:
                gone[k : k + 35] = [True] * 35
        want[r.doc_id, len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone) if not g)).hexdigest()] += 1
    got = collections.Counter(tuple(r) for r in substring.strip_repeats(docs, depth=depth, emit="digest").collect())
    assert got == want and sum(k[2] for k in want) > 0
    if depth == 2:
        out = substring.without_repeats(docs)
        assert out.columns == docs.columns and {r["text"] for r in out.collect()} >= {None, "", "a  b   c"}
        assert substring.strip_repeats(empty).count() == 0


@pytest.mark.parametrize("levels", [10, 11])
def test_structured_words_are_told_apart(spark, levels):
    one = "ab"
    for _ in range(levels - 1):
        one += one.translate(str.maketrans("ab", "ba"))
    other = one.translate(str.maketrans("ab", "ba"))
    rest = " ".join(f"w{k}" for k in range(34))
    d = spark.createDataFrame([(1, f"{one} {rest}"), (2, f"{other} {rest}")], "doc_id long, text string")
    assert [r["__gone"] for r in substring.strip_repeats(d, emit="digest").collect()] == [0, 0]
    same = spark.createDataFrame([(1, f"{one} {rest}"), (None, f"{one} {rest}"), (None, None)], "doc_id long, text string")
    assert sorted(r["__gone"] for r in substring.strip_repeats(same, emit="digest").collect()) == [0, 35, 35]


def test_chunks_and_blocks_grow_together(spark, docs, monkeypatch):
    want = collections.Counter(tuple(r) for r in substring.strip_repeats(docs, emit="digest").collect())
    monkeypatch.setattr(substring, "GROW_BYTES", 1 << 16)
    assert collections.Counter(tuple(r) for r in substring.strip_repeats(docs, emit="digest").collect()) == want


def test_packed_offsets():
    at = np.unique(np.random.default_rng(2).integers(0, 1 << 22, 50))
    assert np.array_equal(substring.unpack(substring.pack(at)), at)
    assert np.array_equal(substring.unpack(substring.pack(np.array([0, 65_535, 131_070, 200_000]))), [0, 65_535, 131_070, 200_000])


def test_toxicity(spark, docs):
    rnd = random.Random(4)
    vocab = ["".join(rnd.choice("abdegilnorst") for _ in range(rnd.randint(3, 7))) for _ in range(400)]

    def text(bad):
        w = [rnd.choice(vocab) for _ in range(rnd.randint(20, 200))]
        return " ".join(w[:5] + (["zuckwort" + rnd.choice(["en", "s", ""])] if bad else []) + w[5:])

    rows = [(k, text(k % 8 == 0), int(k % 8 == 0)) for k in range(600)]
    d = spark.createDataFrame([(k, t) for k, t, _ in rows] + [(9000, None), (9001, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(k, y) for k, _, y in rows] + [(None, 1), (3, None), (10**6, 1)], "doc_id long, toxic int")
    got = {r["doc_id"]: r for r in toxicity.toxicity(d, labels).collect()}
    held = [(k, y) for k, _, y in rows if got[k]["held_out"]]
    assert 60 < len(held) < 180 and np.mean([got[k]["predicted"] == y for k, y in held]) > 0.97
    assert got[9000]["score"] == got[9001]["score"] and got[9000]["predicted"] == 0
    kept = toxicity.not_toxic(d, labels)
    assert kept.columns == d.columns and kept.count() == sum(r["predicted"] == 0 for r in got.values())
    none = toxicity.toxicity(docs, labels.limit(0)).collect()
    assert len(none) == docs.count() and all(r["predicted"] == 0 for r in none)


def test_toxicity_edges(spark):
    rnd = random.Random(9)
    vocab = ["".join(rnd.choice("abdegilnorst") for _ in range(rnd.randint(3, 7))) for _ in range(300)]
    rows = [(k, " ".join([rnd.choice(vocab) for _ in range(60)] + (["grimwort"] if k % 4 == 0 else [])), int(k % 4 == 0)) for k in range(240)]
    long = " ".join(rnd.choice(vocab) for _ in range(60_000))
    extra = [(1000, long), (1001, long + " grimwort"), (1001, long + " grimwort"), (5, rows[5][1]), (None, rows[4][1])]
    d = spark.createDataFrame([(k, t) for k, t, _ in rows] + extra, "doc_id long, text string").withColumn("label", F.lit("x")).withColumn("score", F.lit(2)).withColumn("toxic", F.lit(0))
    labels = spark.createDataFrame([(k, y) for k, _, y in rows], "doc_id long, toxic int").withColumn("text", F.lit("clash"))
    out = toxicity.toxicity(d, labels).collect()
    got = {r["doc_id"]: r for r in out}
    assert len(out) == len(rows) + len(extra) and [r["score"] for r in out if r["doc_id"] == 1001] == [got[1001]["score"]] * 2
    assert got[1001]["score"] > got[1000]["score"] and got[1000]["predicted"] == 0 and got[None]["predicted"] == 1 and got[None]["held_out"]
    # The score of a text is that of the model on its distinct features, one by one.
    model = toxicity.train(*toxicity.training_data(d, labels))
    for k, t, _ in rows[:20]:
        seen = {int(f) for w in dict.fromkeys(t.lower().split()) for n in model.settings.sizes for f in grams(w, n, model.settings)}
        assert got[k]["score"] == pytest.approx(1 / (1 + math.exp(-model.bias - sum(float(model.weight[f]) for f in seen))), abs=1e-6)
    assert toxicity.toxicity(d.limit(0), labels).count() == 0 and toxicity.not_toxic(d.limit(0), labels).count() == 0


def grams(word, n, s):
    """Numbers of the n-grams of one word, blanks at its ends, character by character."""
    line = [32, *map(ord, word), 32]
    for i in range(len(line) - n + 1):
        code = line[i]
        for x in line[i + 1 : i + n]:
            code = (code * 0x9E3779B97F4A7C15 + x) % 2**64
        yield code * (0xD6E8FEB86659FD95 + 2 * n) % 2**64 >> 64 - s.hash_bits


def test_pipeline_runs_and_keeps_its_columns(spark, tiny):
    import corpus_pipeline

    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    names, n = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, tiny).cache()
        assert out.columns == names, name
        if name in ("toxicity", "simhash_near_dedup"):
            assert out.join(docs.select("doc_id"), "doc_id", "left_anti").count() == 0 and 0.6 * n < out.count() <= docs.count()
        docs = out
    last = corpus_pipeline.STAGES[-1][1](spark, docs, tiny)
    assert last.columns == [*names, "ids"] and last.count() == docs.count()
    assert all(stage(spark, docs.limit(0), tiny).count() == 0 for _, stage in corpus_pipeline.STAGES)
