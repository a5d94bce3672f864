import hashlib
import zlib

import numpy as np
import pandas as pd
import pytest

from patternspark.llm import ann, bpe, licences, mixing, quality, simhash, simple8b, toxicity, vectors, warc
from patternspark.llm.common import mix64, range_hashes, shielded, word_spans
from patternspark.llm.components import components

vocab = pytest.importorskip("patternspark._tokenizer_assets")
D = "/root/testdata/sf0.001"
TEXTS = ["", None, "  a  b\n\n c", "one two", "It's 5 o'clock, isn't it?  日本語 \U0001f600", "x" * 5000, "word " * 3000, "a\tb \n c\r\n", "same text here", "same text here", "\x00zero", " lead", "trail "]
DDL = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(k, t, None if k % 3 else "en", "s" if k % 2 else None, None) for k, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows + [rows[9], (None, "no id", "en", "s", 1)], DDL)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DDL)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(k, k % 2, (k + 1) % 2) for k in range(12)] + [(None, 1, 1), (3, None, None)], "doc_id bigint, quality int, toxic int")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{D}/documents.parquet")


def test_words_hash_by_content():
    buf = np.frombuffer(b"ab  cd\tab\nabcd", np.uint8)
    s, e = word_spans(buf)
    h = range_hashes(buf, s, e)
    assert [bytes(buf[a:b]) for a, b in zip(s, e)] == [b"ab", b"cd", b"ab", b"abcd"] and h[0] == h[2] and len(set(h.tolist())) == 3
    assert len(set(mix64(np.arange(1000, dtype=np.uint64)).tolist())) == 1000


@pytest.mark.parametrize("seed", range(6))
def test_simple8b_round_trip(seed):
    r = np.random.default_rng(seed)
    runs = [r.integers(0, 1 << int(r.integers(1, 64)), int(r.integers(0, 200)), dtype=np.uint64) for _ in range(20)] + [np.zeros(500, np.uint64), np.array([2**60 - 1, 2**60, 2**64 - 1, 0, 2**53 + 1], np.uint64)]
    words, sizes = simple8b.encode_runs(np.concatenate(runs), [len(x) for x in runs])
    at = 0
    for x, n in zip(runs, sizes, strict=True):
        assert simple8b.decode(words[at : at + n]).tolist() == x.tolist()
        at += n
    assert at == len(words)


def test_token_files(spark, odd, none):
    path = vocab.path("byte_bpe_50k.json")
    got = simple8b.token_files(odd.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"]), path).toPandas().sort_values("doc_id")
    from tokenizers import Tokenizer

    engine = Tokenizer.from_file(path)
    ids = [np.array(engine.encode(t or "", add_special_tokens=False).ids + [0], "<u4") for t in TEXTS]
    n = [len(x) for x in ids]
    assert got.n_tokens.tolist() == n and got.start.tolist() == (np.cumsum(n) - n).tolist()
    assert got.ids_crc32.tolist() == [zlib.crc32(x.tobytes()) for x in ids]
    every = simple8b.token_files(odd, path).toPandas()
    assert len(every) == len(TEXTS) + 2 and every[every.doc_id.isna()].start.tolist() == [0]
    assert simple8b.token_files(none, path).count() == 0


def test_byte_bpe(odd, none):
    import tiktoken

    path = vocab.path("byte_bpe_multi_50k.tiktoken")
    ref = tiktoken.Encoding("own", pat_str=vocab.PATTERN, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    got = bpe.fingerprints(odd, path, vocab.PATTERN).toPandas().dropna(subset="doc_id").drop_duplicates().sort_values("doc_id")
    for t, r in zip(TEXTS, got.itertuples(), strict=True):
        ids = np.array(ref.encode_ordinary(t or ""), "<u4")
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(ids.tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest()
    assert bpe.fingerprints(none, path, vocab.PATTERN).count() == 0
    codec = bpe.ByteBpe(path, vocab.PATTERN, entries=5)
    assert [codec.decode(x).decode() for x in codec.encode(TEXTS)] == [t or "" for t in TEXTS]


def by_hand(text):
    import xxhash

    words = (text or "").encode().lower().split()
    shingles = [b" ".join(words[k : k + 3]) for k in range(max(1, len(words) - 2))] if words else []
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def test_fingerprints(odd):
    got = {r.doc_id: r.fp & (1 << 64) - 1 for r in simhash.fingerprints(odd).collect()}
    assert all(got[k] == by_hand(t) for k, t in enumerate(TEXTS))


def roots(fps, radius=3):
    parent = list(range(len(fps)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(fps)):
        for b in range(a):
            if (fps[a] ^ fps[b]).bit_count() <= radius:
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return [find(k) for k in range(len(fps))]


def test_links_find_every_pair_within_three_bits(spark):
    r = np.random.default_rng(3)
    base = [int(x) for x in r.integers(0, 1 << 63, 12, dtype=np.uint64)]
    fps = []
    for x in base:
        fps.append(x)
        for k in (1, 2, 3, 4, 5):
            for lo, hi in ((0, 64), (0, 21), (21, 42), (42, 64)):
                y = x
                for b in r.choice(np.arange(lo, hi), k, replace=False):
                    y ^= 1 << int(b)
                fps.append(y)
    fps = sorted(set(fps), key=lambda x: x - (1 << 64) if x >> 63 else x)
    signed = [x - (1 << 64) if x >> 63 else x for x in fps]
    found = {x.node: x.root for x in components(simhash.links(spark.createDataFrame([(x,) for x in signed], "fp bigint"))).collect()}
    want = roots(fps)
    assert [found.get(x, x) for x in signed] == [signed[k] for k in want]


def test_near_copies_and_keep_one(spark, odd, none, docs):
    got = simhash.near_copies(docs).toPandas().sort_values("doc_id")
    fps = [int(x, 16) for x in got.fingerprint]
    ids = got.doc_id.tolist()
    assert got.component_id.tolist() == [ids[k] for k in roots(fps)]
    kept = simhash.keep_one(odd)
    assert kept.columns == odd.columns and kept.where("text = 'same text here'").count() == 1 and kept.where("doc_id IS NULL").count() == 1
    assert simhash.near_copies(none).count() == 0 and simhash.keep_one(none).count() == 0


def test_components(spark):
    chain = [(k, k + 1) for k in range(40)] + [(100, 101), (101, 100), (7, 7), (200, 300), (None, 4)]
    got = {r.node: r.root for r in components(spark.createDataFrame(chain, "a bigint, b bigint")).collect()}
    assert all(got[k] == 0 for k in range(41)) and got[101] == 100 and got[300] == 200
    assert components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_toxicity_grammar():
    g = toxicity.Grammar({"moron": 5.0, "vequ": 4.0}, [1.0] * 5, -3.0)
    one = lambda text: g.channels(text).nonzero()[0].tolist()
    assert one("a plain clause") == [] and one("the moron left") == [0] and one("you moron") == [1]
    assert one("this is not moron") == [2] and one('he said moron') == [3] and one("kill you") == [4] and one("oxymoron") == []
    assert one("Vequoir. fine") == [0] and g.score("you moron") > 0.8 > 0.1 > g.score("fine") and g.score(None) == g.score("")


def test_toxicity(spark, odd, none, labels):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    own = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = toxicity.verdicts(docs, own).toPandas().merge(own.toPandas(), on="doc_id")
    held = got[got.held_out]
    assert (held.predicted == held.toxic).mean() > 0.93 and held[held.toxic == 0].predicted.sum() <= 1
    assert toxicity.verdicts(odd, labels).count() == len(TEXTS) + 2 and toxicity.verdicts(none, labels).count() == 0
    clash = odd.withColumn("_score", odd.doc_id).withColumn("_id", odd.doc_id)
    assert toxicity.keep_clean(clash, labels.where("false")).columns == clash.columns


def test_quality(spark, odd, none, labels):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    own = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = quality.resample(docs, own).toPandas().merge(own.toPandas(), on="doc_id")
    assert got[got.quality == 1].kept.mean() > 0.98 and got[got.quality == 0].kept.mean() < 0.05
    assert quality.resample(odd, labels).count() == len(TEXTS) + 2
    assert quality.resample(odd, labels.where("false")).where("NOT kept").count() == 0 and quality.resample(none, labels).count() == 0
    clash = odd.withColumn("_key", odd.doc_id)
    assert quality.keep_good(clash, labels).columns == clash.columns


def test_kth_largest(spark):
    values = [float(x) for x in np.random.default_rng(1).normal(size=3000)] + [0.5] * 50
    df = spark.createDataFrame([(x,) for x in values], "_key double")
    ranked = sorted(values, reverse=True)
    for k in (1, 7, 900, 1000, 3049):
        assert quality.kth_largest(df, k, bins=16, few=5) == ranked[k - 1]
    assert quality.kth_largest(df, 3050) == -np.inf and quality.kth_largest(df, 0) == np.inf


def test_licences(odd, none, docs):
    filler = "alpha beta gamma delta epsilon zeta eta theta iota kappa " * 30
    texts = [filler + v + " " + filler for v in licences.TEMPLATES.values()]
    found = licences.Scanner(licences.TEMPLATES).scan([t.encode() for t in texts])
    assert {(d, n) for d, n, *_ in found} >= set(enumerate(licences.TEMPLATES))
    words = licences.TEMPLATES["GPL-notice"].split()
    words[3] = "thing"
    assert (0, "GPL-notice") in {f[:2] for f in licences.Scanner(licences.TEMPLATES).scan([(filler + " ".join(words)).encode()])}
    sets = {k: licences.shingle_set(licences.words_of(v.encode())) for k, v in licences.TEMPLATES.items()}
    want = {(r.doc_id, k) for r in docs.collect() for k, s in sets.items() if len(s & licences.shingle_set(licences.words_of(r.text.encode()))) / len(s) >= 0.8}
    assert {(r.doc_id, r.licence) for r in licences.scan(docs).collect()} == want
    assert licences.scan(odd).count() == 0 and licences.scan(none).count() == 0


def test_warc(spark, tmp_path):
    rows = [(1, "http://a.b/c", "<html lang=en><title>T &amp; t</title><script>x</script><p>Hi<br>you <a href='/x'>go</a><!-- no --></html>"), (2, None, None), (None, "u v\n", ""), (1, "http://a.b/c", "<p>unclosed")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    got = warc.derivatives(pages).toPandas()
    assert len(got) == 4 and (got.refers_to == got.response_id).all() and got.n_outlinks.tolist() == [1, 0, 0, 0]
    warc.write_files(warc.records(pages), str(tmp_path / "w"))
    back = warc.read_files(spark, str(tmp_path / "w")).collect()
    assert len(back) == 12 and {r.headers["WARC-Type"] for r in back} == {"response", "metadata", "conversion"}
    for r in back:
        assert warc.digest(bytes(r.block)) == r.headers["WARC-Block-Digest"]
        if r.headers["WARC-Type"] != "response":
            source = [x for x in back if x.headers["WARC-Record-ID"] == r.headers["WARC-Refers-To"]]
            assert source and source[0].headers["WARC-Payload-Digest"] in {x.headers["WARC-Payload-Digest"] for x in back if "WARC-Payload-Digest" in x.headers}
    assert warc.visible_text(rows[0][2]) == "T & t\nHi\nyou go"
    assert warc.derivatives(pages.where("false")).count() == 0 and list(warc.parse(b"junk")) == []


def test_mixing(spark, odd, none):
    cells = spark.createDataFrame([(s, g, t, float(10 + 7 * i + 3 * j + k)) for i, s in enumerate("abc") for j, g in enumerate(["en", None]) for k, t in enumerate(["x", "y"])], "_source string, _lang string, _topic string, tokens double")
    target = spark.createDataFrame([("a", 0.2), ("b", 0.3), ("c", 0.5)], "_source string, share double")
    raked = mixing.rake(cells, {"_source": target}).toPandas()
    assert np.allclose(raked.groupby("_source").weight.sum(), [0.2, 0.3, 0.5], atol=1e-6) and abs(raked.weight.sum() - 1) < 1e-9
    lang = cells.toPandas().groupby("_lang", dropna=False).tokens.sum() ** mixing.TEMPER
    assert np.allclose(raked.groupby("_lang", dropna=False).weight.sum(), lang / lang.sum(), atol=1e-4)
    got = mixing.report(odd).toPandas()
    assert len(got) == len(TEXTS) + 2 and got.rate.between(0, 1).all() and not got[got.tokens == 0].kept.any()
    assert mixing.report(none).count() == 0 and mixing.sampled(none).columns == none.columns
    plan = mixing.report(odd)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


VECTORS = "vec_id bigint, embedding array<float>, label int"


def vector_rows(n=400, dim=16):
    r = np.random.default_rng(5)
    m = r.normal(size=(n, dim)).astype("f4")
    m[100:140] = m[100] + 0.05 * r.normal(size=(40, dim)).astype("f4")
    m[200:210] = m[200]
    rows = [(k, [float(x) for x in m[k]], int(k % 3)) for k in range(n)]
    return rows + [(900, None, 1), (920, [0.0] * dim, 1), (940, [float("nan")] * dim, 1), (960, [None] * dim, 1), (980, [1.0], None), (None, [1.0] * dim, 0)]


def test_nearest(spark):
    rows = vector_rows()
    got = ann.nearest(spark.createDataFrame(rows, VECTORS), k=20, block=64).toPandas()
    m = np.array([x[1] for x in rows[:400]], float)
    for q in range(0, 400, 20):
        s = m @ m[q]
        order = [k for k in np.lexsort((np.arange(400), -s)) if k != q][:20]
        own = got[got.query_id == q].sort_values("rank")
        assert own.vec_id.tolist() == order and np.allclose(own.score, s[order], rtol=0, atol=1e-12)
    assert set(got.query_id) == set(range(0, 400, 20))
    few = ann.nearest(spark.createDataFrame(rows[:5], VECTORS))
    assert few.count() == 4 and ann.nearest(spark.createDataFrame([], VECTORS)).count() == 0


@pytest.mark.parametrize("tile", [2048, 16])
def test_vector_copies(spark, monkeypatch, tile):
    monkeypatch.setattr(vectors, "TILE", tile)
    rows = vector_rows()
    got = vectors.near_copies(spark.createDataFrame(rows, VECTORS)).toPandas().dropna(subset="vec_id").sort_values("vec_id")
    m, lab = np.array([x[1] for x in rows[:400]], float), np.array([x[2] for x in rows[:400]])
    u = m / np.linalg.norm(m, axis=1)[:, None]
    near = (u @ u.T >= 0.93) & (lab[:, None] == lab)
    np.fill_diagonal(near, False)
    assert got.n_links.tolist()[:400] == near.sum(1).tolist() and got.n_links.tolist()[400:] == [0] * 5
    comp = list(range(400))
    for _ in range(50):
        comp = [min([comp[k], *(comp[j] for j in np.flatnonzero(near[k]))]) for k in range(400)]
    assert got.component_id.tolist() == comp + [900, 920, 940, 960, 980]
    assert vectors.near_copies(spark.createDataFrame([], VECTORS)).count() == 0


def test_recall_is_calibrated():
    width, least, rounds = vectors.calibrate(0.93, 6)
    assert vectors.calibrate(0.93, 0)[2] == 1 and least >= 1 and rounds > 10
    r = np.random.default_rng(0)
    a = r.normal(size=(2000, 64))
    a /= np.linalg.norm(a, axis=1)[:, None]
    n = r.normal(size=a.shape)
    n -= (n * a).sum(1)[:, None] * a
    b = 0.93 * a + np.sqrt(1 - 0.93**2) * n / np.linalg.norm(n, axis=1)[:, None]
    d = vectors.directions(1, 64, vectors.PROJECTIONS)
    assert ((np.abs(a @ d - b @ d) <= width).sum(1) >= least).all()


def test_shielded(odd):
    clash = odd.withColumn("_w", odd.doc_id).withColumn("extra__5", odd.doc_id)
    assert shielded(clash, lambda d: d.withColumn("_w", d.doc_id).drop("_w")).columns == clash.columns


def test_pipeline_stages(spark, odd, none, labels, tmp_path):
    import corpus_pipeline

    for name, df in (("documents", odd), ("labels", labels)):
        df.write.parquet(str(tmp_path / f"{name}.parquet"))
    docs = odd
    for name, stage in corpus_pipeline.STAGES:
        empty = stage(spark, none, str(tmp_path))
        out = stage(spark, docs, str(tmp_path)).cache()
        assert empty.count() == 0 and out.count() <= docs.count()
        if name != "byte_bpe":
            assert out.columns == odd.columns == empty.columns
            docs = out
