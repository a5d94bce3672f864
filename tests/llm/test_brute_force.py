"""Operators without SQL against independent computations, and rows that are out of the ordinary."""

import gzip
import hashlib
import html.parser
import itertools
import math
import random
import time

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from patternspark.llm import ann, bpe, licences, mixing, quality, simhash, simple8b, toxicity, vectors, warc
from patternspark.llm.transducers import best, compose, machine

vocab = pytest.importorskip("patternspark._tokenizer_assets")
D = "/root/testdata/sf0.001"
DDL = "doc_id bigint, text string, lang string, source string, n_chars bigint"
VECTORS = "vec_id bigint, embedding array<float>, label int"


def strings(n, seed):
    r = random.Random(seed)
    bits = ["a", "b", "Zoe", "the", "été", "日本", "\U0001f600", "'s", "12", "345", " ", "  ", "\n", "\r\n", "\t", "\0", " \0", ".", ",", "!?", " ", " ", "\x0b", "\x1f", "\x85", "<|endoftext|>", "<|endof", "_", "é", "é"]
    return ["".join(r.choices(bits, k=r.randrange(0, 9))) for _ in range(n)]


def test_random_strings_as_the_tokenizers_library():
    from tokenizers import Tokenizer

    path = vocab.path("byte_bpe_50k.json")
    engine, own, texts = Tokenizer.from_file(path), simple8b.library_encoder(path), strings(100_000, 1)
    for at in range(0, len(texts), 10_000):
        part = texts[at : at + 10_000]
        want = [np.array(e.ids, "<u4").tobytes() for e in engine.encode_batch(part, add_special_tokens=False)]
        assert own.encode(part) == want


def test_random_strings_as_tiktoken():
    import tiktoken

    path = vocab.path("byte_bpe_multi_50k.tiktoken")
    ref = tiktoken.Encoding("own", pat_str=vocab.PATTERN, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    codec, texts = bpe.ByteBpe(path, vocab.PATTERN), strings(100_000, 2)
    for at in range(0, len(texts), 10_000):
        part = texts[at : at + 10_000]
        got = codec.encode(part)
        assert got == [np.array(x, "<u4").tobytes() for x in ref.encode_ordinary_batch(part, num_threads=1)]
        assert [codec.decode(x).decode() for x in got] == part


def test_repeated_ids_split_over_shards(spark, tmp_path):
    rows = [(7, f"text {k}") for k in range(300)] + [(None, "none")] * 5 + [(k, "x y") for k in range(100)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(5)
    simple8b.write_files(docs, str(tmp_path / "t"), vocab.path("byte_bpe_50k.json"), shards=9)
    got = simple8b.read_files(spark, str(tmp_path / "t")).toPandas().sort_values("start")
    ids = got.doc_id.fillna(-1).tolist()
    assert ids == sorted(ids) and len(ids) == len(rows) and got.shard.nunique() > 5
    assert got.start.tolist() == (np.cumsum(got.n_tokens) - got.n_tokens).tolist()


# Toxicity


def uncomposed(tape, grades, weights):
    """All accepting paths through the machines one after the other; the best of them."""
    front = [(0.0, tuple(tape))]
    for m in toxicity.cascade(weights):
        out = []
        for w, symbols in front:
            paths = [(w, (), m.start)]
            for x, g in zip(symbols, grades, strict=True):
                paths = [(v + a * g, (*done, y), t) for v, done, s in paths for y, a, t in m.arcs.get((s, x), ())]
            out += [(v, done) for v, done, s in paths if s in m.final]
        front = out
    return min(front, key=lambda x: (-x[0], x[1]))


def test_composed_machine_is_the_cascade():
    r, whole = random.Random(3), toxicity._clause_machine(tuple(toxicity.PRIOR.values()))
    for _ in range(3000):
        tape = r.choices("ITGNRO", k=r.randrange(0, 11))
        grades = [r.choice([0.5, 1.0, 3.0]) for _ in tape]
        got, want = best(whole, tape, grades), uncomposed(tape, grades, toxicity.PRIOR)
        assert got[1] == want[1] and abs(got[0] - want[0]) < 1e-9


def test_best_path_takes_the_heavier_way():
    a = machine("s", [("s", "x", "l", 1.0, "l"), ("s", "x", "r", 2.0, "r"), ("l", "y", "y", 5.0, "e"), ("r", "y", "y", 1.0, "e"), ("r", "z", "z", 0.0, "e"), ("s", "q", "q", 9.0, "lost")], ["e"])
    assert best(a, "xy") == (6.0, ("l", "y")) and best(a, "xz") == (2.0, ("r", "z")) and best(a, "xx") is None and best(a, "q") is None
    b = machine(0, [(0, "l", "L", 0.5, 0), (0, "r", "R", 4.5, 0), (0, "y", "Y", 0.0, 0)], [0])
    assert best(compose(a, b), "xy") == (7.5, ("R", "Y"))


def test_every_channel_fires():
    g = toxicity.Grammar({"moron": 4.0}, None, -3.0)
    fired = {n for t in ("the moron left", "you moron", "moron, you", "not a moron", "he never was a moron", "they said: moron", "kill you", "you kill") for _, found in g.matches(t) for n, _ in found}
    assert fired == set(toxicity.CHANNELS)
    assert not list(g.matches("kill time")) and not list(g.matches("he said: kill you"))


def test_scores_are_those_of_the_uncomposed_machines(spark):
    docs, own = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    g = toxicity.fit(docs, own)
    assert g.score("the " + max(g.stems, key=g.stems.get).removesuffix("$") + " left") < toxicity.THRESHOLD
    weights = dict(zip(toxicity.CHANNELS, g.weights, strict=True))
    rows = docs.join(toxicity.verdicts(docs, own), "doc_id").select("text", "score").toPandas().sample(250, random_state=1)
    for text, score in zip(rows.text, rows.score, strict=True):
        total = 0.0
        for clause in toxicity.CLAUSE.split(text.lower()):
            tape = [g.mark(w) for w in toxicity.WORD.findall(clause)]
            if any(m in toxicity.ATTACKS for m, _ in tape):
                total += uncomposed([m for m, _ in tape], [x for _, x in tape], weights)[0]
        assert abs(score - 1 / (1 + math.exp(-(total + g.bias)))) < 1e-9


def test_contradicting_labels_teach_nothing(spark):
    docs = spark.createDataFrame([(k, f"clean words number {k}" if k % 2 else f"vile words number {k}") for k in range(40)], "doc_id bigint, text string")
    rows = [(k, (k + 1) % 2) for k in range(40)]
    both = spark.createDataFrame(rows + [(k, k % 2) for k in range(40)], "doc_id bigint, toxic int")
    assert not toxicity.fit(docs, both).stems
    twice = spark.createDataFrame(rows + rows, "doc_id bigint, toxic int")
    assert toxicity.fit(docs, twice).stems == toxicity.fit(docs, spark.createDataFrame(rows, "doc_id bigint, toxic int")).stems


def test_similar_texts_count_once_shared_passages_do_not(spark):
    r = random.Random(4)
    words = lambda n: " ".join("".join(r.choices("abcdefgh", k=6)) for _ in range(n))
    shared, base = words(20), words(200)
    texts = [base, base + " end", "start " + base] + [f"{shared} {words(30)}" for _ in range(10)]
    got = toxicity.once_each(spark.createDataFrame([(t, 1) for t in texts], "text string, toxic int")).collect()
    assert sum(base in x.text for x in got) == 1 and sum(shared in x.text for x in got) == 10


# Quality


def test_gumbel_keys_draw_by_weight(spark):
    weight = [math.log(8), math.log(4), math.log(2), math.log(1), math.log(1)]
    p = np.exp(weight) / np.exp(weight).sum()
    pairs = sum((p[i] * p[j] / (1 - p[i]) for i, j in itertools.permutations(range(5), 2) for _ in [0]), 0.0)
    assert abs(pairs - 1) < 1e-12
    want = np.array([sum(p[i] * p[j] / (1 - p[i]) for i, j in itertools.permutations(range(5), 2) if d in (i, j)) for d in range(5)])
    docs = spark.createDataFrame(list(enumerate(weight)), "doc_id bigint, w double")
    runs = 20_000
    keyed = docs.join(spark.range(runs).withColumnRenamed("id", "seed")).withColumn("key", F.col("w") + quality.gumbel(F.col("doc_id"), F.col("seed")))
    got = keyed.groupBy("seed").agg(F.slice(F.sort_array(F.collect_list(F.struct("key", "doc_id")), False), 1, 2)["doc_id"].alias("top")).select(F.explode("top").alias("doc_id")).groupBy("doc_id").count().toPandas().set_index("doc_id")["count"].sort_index()
    assert np.abs(got.to_numpy() / runs - want).max() < 0.015


def slow_features(text):
    """Words, word pairs and shapes of one text, word by word, through the hashes of one-word buffers."""
    bucket, doc = quality.features([text])
    assert not len(doc) or doc.max() == 0
    return bucket


def test_weights_and_sample_by_hand(spark):
    docs, own = (spark.read.parquet(f"{D}/{t}.parquet") for t in ("documents", "labels"))
    got = quality.resample(docs, own).toPandas().set_index("doc_id")
    texts, good = {r.doc_id: r.text.encode() for r in docs.collect()}, {r.doc_id: r.quality for r in own.collect()}
    raw, target = np.zeros(quality.BUCKETS), np.zeros(quality.BUCKETS)
    for i, t in texts.items():
        for b in slow_features(t):
            raw[b] += 1
            target[b] += good.get(i) == 1
    half = quality.BUCKETS // 2
    for i, t in texts.items():
        total = 0.0
        for b in slow_features(t):
            part = slice(0, half) if b < half else slice(half, None)
            share = raw[b] / raw[part].sum()
            total += math.log((target[b] + quality.SMOOTH * share) / (target[part].sum() + quality.SMOOTH) / share)
        assert abs(total - got.log_weight[i]) < 1e-6 * max(1, abs(total))
    noise = spark.createDataFrame([(i,) for i in texts], "doc_id bigint").select("doc_id", quality.gumbel(F.col("doc_id")).alias("g")).toPandas().set_index("doc_id").g
    assert np.allclose(got.sample_key, got.log_weight + noise)
    k = got.kept.sum()
    assert set(got[got.kept].index) == set(got.sample_key.nlargest(k).index) and 0 < k < len(got)
    few = quality.resample(docs, own, share=0.25).toPandas()
    assert few.kept.sum() == round(0.25 * len(few))


def test_repeated_labels_and_rows(spark):
    docs = spark.createDataFrame([(k, "good plain words here" if k % 2 else "bad!!! bad!!! bad!!!") for k in range(30)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(30)] + [(1, 0), (2, 0)], "doc_id bigint, quality int")
    twice = docs.unionAll(docs)
    got = quality.resample(twice, labels).toPandas()
    # Repeated rows go together; of a text that the target has, more weight than of one it lacks; the contradicting labels change no count of rows.
    assert len(got) == 60 and got.groupby("doc_id").kept.nunique().max() == 1
    assert got[got.doc_id % 2 == 1].log_weight.min() > got[got.doc_id % 2 == 0].log_weight.max()


# SimHash


def test_one_document_of_each_component_stays(spark):
    same = "one two three four five six seven eight"
    rows = [(5, same), (5, "quite another text that nobody shares at all"), (3, same), (9, same), (9, same), (8, None), (6, ""), (None, same), (20, "alone in the world of many words"), (20, "alone in the world of many words")]
    docs = spark.createDataFrame([(i, t, None, None, 1) for i, t in rows], DDL).withColumn("_stay", F.lit(1)).withColumn("_mark", F.lit(2))
    kept = simhash.keep_one(docs)
    assert kept.columns == docs.columns
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.text or "") for r in kept.collect()) == [(-1, same), (3, same), (5, "quite another text that nobody shares at all"), (6, ""), (20, "alone in the world of many words")]


def test_frequent_fingerprints(spark):
    docs = spark.createDataFrame([(k, "the same text again and again" if k % 3 else f"text number {k} of its own kind") for k in range(4000)], "doc_id bigint, text string")
    got = simhash.near_copies(docs).toPandas()
    assert len(got) == 4000 and (got[got.doc_id % 3 != 0].component_id == 1).all()


# Vectors


def linked(m, lab, ids, cosine=0.93):
    u = m / np.linalg.norm(m, axis=1)[:, None]
    near = (u @ u.T >= cosine) & (lab[:, None] == lab)
    np.fill_diagonal(near, False)
    root = vectors.local_roots(len(m), *np.nonzero(near))
    low = {}
    for r, i in zip(root, ids, strict=True):
        low[r] = min(low.get(r, i), i)
    return near.sum(1), [low[r] for r in root]


def test_local_roots():
    r = np.random.default_rng(0)
    for n, e in ((50, 20), (50, 60), (200, 150), (1000, 999)):
        a, b = r.integers(0, n, e), r.integers(0, n, e)
        if n == 1000:
            order = r.permutation(n)
            a, b = order[:-1], order[1:]
        want = list(range(n))
        for _ in range(n):
            new = list(want)
            for x, y in zip(a, b, strict=True):
                new[x] = new[y] = min(new[x], new[y])
            if new == want:
                break
            want = new
        assert vectors.local_roots(n, a, b).tolist() == want


@pytest.mark.parametrize("n, cell, tile", [(3000, 512, 2048), (1500, 64, 100)])
def test_links_over_sign_cells(spark, monkeypatch, n, cell, tile):
    monkeypatch.setattr(vectors, "CELL", cell)
    monkeypatch.setattr(vectors, "TILE", tile)
    r = np.random.default_rng(n)
    m = r.normal(size=(n, 24)).astype("f4")
    for k in range(0, n, 10):
        m[k : k + 8] = m[k] + np.float32(0.28) * r.normal(size=(8, 24)).astype("f4") * (k % 30 > 0)
    m[100:400:3] = m[100] + np.float32(0.02) * r.normal(size=(100, 24)).astype("f4")
    lab = (np.arange(n) % 50 == 49).astype(int)
    got = vectors.near_copies(spark.createDataFrame([(k, m[k].tolist(), int(lab[k])) for k in range(n)], VECTORS)).toPandas().sort_values("vec_id")
    want, comp = linked(m.astype(float), lab, list(range(n)))
    assert want.sum() > 2000 and got.n_links.tolist() == want.tolist() and got.component_id.tolist() == comp


def test_ids_repeated_with_other_vectors(spark):
    rows = [(5, [1.0, 0.0, 0.0], 1), (5, [0.0, 1.0, 0.0], 1), (7, [0.99, 0.05, 0.0], 1), (7, [0.99, 0.05, 0.0], 1), (8, [1.0, 0.0], 1)]
    got = sorted((r.vec_id, r.n_links, r.component_id, r.kept) for r in vectors.near_copies(spark.createDataFrame(rows, VECTORS)).collect())
    assert got == [(5, 0, 5, True), (5, 2, 5, True), (7, 2, 5, False), (7, 2, 5, False), (8, 0, 8, True)]


def test_a_large_group_of_near_copies_returns_no_pairs(spark):
    r = np.random.default_rng(1)
    m = 1 + 0.01 * r.normal(size=(1200, 8))
    classes = spark.createDataFrame([(k, "a", m[k].tolist(), 1) for k in range(1200)], "rep bigint, label string, v array<double>, size bigint")
    got = vectors.class_links(classes).toPandas()
    assert len(got) < 10 * 1200 and got[got.near > 0].groupby("a").near.sum().eq(1199).all()


def test_neighbours_of_every_length_ties_and_repeats(spark):
    r = np.random.default_rng(6)
    rows = [(k, r.normal(size=8).round(1).tolist(), 0) for k in range(300)] + [(1000 + k, r.normal(size=3).tolist(), 0) for k in range(45)]
    rows += [(k, [1.0] * 8, 0) for k in range(2000, 2200)] + [(40, rows[40][1], 0), (2020, [1.0] * 8, 0), (61, [9.0] * 8, 0), (1100, [], 0), (1120, None, 0)]
    df = spark.createDataFrame(rows, VECTORS).withColumn("row", F.lit(1)).withColumn("dim", F.lit(2))
    got = ann.nearest(df, block=32).toPandas()
    data = {(i, tuple(np.float32(v).astype(float))) for i, v, _ in rows if v}
    for q, v in data:
        if q % 20:
            continue
        best = sorted((-sum(a * b for a, b in zip(v, x, strict=True)), i) for i, x in data if i != q and len(x) == len(v))[:20]
        own = got[got.query_id == q].sort_values("rank")
        assert own["rank"].tolist() == list(range(1, len(best) + 1))
        assert np.allclose(own.score, [-s for s, _ in best], atol=1e-9, rtol=0)
        assert own.vec_id.tolist() == [i for _, i in best] or len({round(s, 9) for s, _ in best}) < len(best)
    assert set(got.query_id) == {q for q, _ in data if q % 20 == 0}


# Mixing


def test_rates_and_draws_by_hand(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet").withColumn("_rate", F.lit(1)).withColumn("rate", F.lit(2))
    got = mixing.report(docs).toPandas().set_index("doc_id").sort_index()
    rows = docs.select("doc_id", "source", "lang", "text").toPandas().set_index("doc_id").sort_index()
    rows["tokens"] = [len(t.split()) for t in rows.text]
    assert (got.tokens - rows.tokens).abs().max() <= 1
    rows["tokens"], rows["topic"] = got.tokens.astype(float), got.topic
    keys = ["source", "lang", "topic"]
    cells = rows[rows.tokens > 0].groupby(keys).tokens.sum().reset_index()
    w = cells.tokens / cells.tokens.sum()
    target = {k: (t := cells.groupby(k).tokens.sum() ** mixing.TEMPER) / t.sum() for k in keys}
    for _ in range(400):
        for k in keys:
            w = w * cells[k].map(target[k]).to_numpy() / w.groupby(cells[k]).transform("sum")
    w /= w.sum()
    low, high = 0.0, 1e9
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if np.minimum(cells.tokens, mid * w).sum() < mixing.KEEP * cells.tokens.sum() else (low, mid)
    cells["rate"] = np.minimum(1, high * w / cells.tokens)
    want = rows.reset_index().merge(cells[[*keys, "rate"]], on=keys, how="left").set_index("doc_id").rate.fillna(0).sort_index()
    assert np.abs(got.rate - want).max() < 0.02
    kept = mixing.sampled(docs)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.select("doc_id").collect()} == set(got[got.kept].index)


def test_a_topic_column_is_used(spark):
    docs = spark.createDataFrame([(k, "some words in a text", "en", "s", "ab"[k % 2]) for k in range(50)], "doc_id bigint, text string, lang string, source string, topic string")
    assert set(mixing.report(docs).toPandas().topic) == {"a", "b"} and mixing.sampled(docs).columns == docs.columns


# Licences


def test_every_template_is_found_and_containment_is_exact():
    r = random.Random(7)
    filler = lambda n: " ".join("".join(r.choices("klmnop", k=5)) for _ in range(n))
    scan = licences.Scanner(licences.TEMPLATES)
    found = total = 0
    for name, template in licences.TEMPLATES.items():
        words = licences.words_of(template.encode())
        wanted = licences.shingle_set(words)
        for _ in range(12):
            own = list(words)
            for _ in range(max(0, len(words) // 60)):
                own[r.randrange(len(own))] = b"other"
            text = f"{filler(r.randrange(0, 400))} ".encode() + b" ".join(own) + f" {filler(50)}".encode()
            share = len(wanted & licences.shingle_set(licences.words_of(text))) / len(wanted)
            got = {n: s for _, n, s, _ in scan.scan([text])}
            total += share >= licences.CONTAINED
            found += name in got and share >= licences.CONTAINED
            assert (name not in got) or abs(got[name] - share) < 1e-9
    assert total > 200 and found == total


# WARC


class Links(html.parser.HTMLParser):
    def __init__(self):
        super().__init__()
        self.links, self.title, self.inside = [], "", False

    def handle_starttag(self, tag, attrs):
        self.inside = tag == "title"
        href = dict(attrs).get("href")
        if tag == "a" and href is not None and href not in self.links:
            self.links.append(href)

    def handle_data(self, data):
        if self.inside and not self.title:
            self.title = data


def test_pages_as_the_standard_parser_reads_them(spark):
    for p in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").limit(200).collect():
        own, ref = warc.read_page(p.html or ""), Links()
        ref.feed(p.html or "")
        assert own.links == ref.links and (own.title or "") == " ".join(ref.title.split()) and "<" not in own.text.replace("<-", "")


@pytest.mark.parametrize("junk", ["<!-- ", "<script> ", "<title> ", "<a href ", "<style></styl ", "</title", "<", "< <!-- x --", "&#99999999999;", "--> <!--"])
def test_hostile_pages_take_linear_time(junk):
    took = time.perf_counter()
    warc.read_page(junk * 100_000)
    assert time.perf_counter() - took < 5
    warc.read_page("&#" + "9" * 100_000 + ";")


def test_files_hold_a_member_a_record_and_are_bounded(spark, tmp_path):
    pages = spark.createDataFrame([(k, f"http://a.b/{k}", f"<p>page {k} ퟿</p>" * 50) for k in range(60)], "page_id bigint, url string, html string")
    warc.write_files(warc.records(pages.coalesce(1)), str(tmp_path / "w"), file_bytes=10_000)
    files = sorted((tmp_path / "w").glob("part-*"))
    assert len(files) > 3 and all(f.stat().st_size < 12_000 for f in files)
    parts = [list(warc.members(f.read_bytes())) for f in files]
    assert sum(len(m) - 1 for m in parts) == 180 and all(len(list(warc.parse(x))) == 1 for m in parts for x in m[:-1])
    assert gzip.decompress(files[0].read_bytes()).startswith(b"WARC/1.1")
    back = warc.read_files(spark, str(tmp_path / "w")).collect()
    assert len({r.headers["WARC-Record-ID"] for r in back}) == 180
    warc.write_files(warc.records(pages), str(tmp_path / "p"), "none")
    assert warc.read_files(spark, str(tmp_path / "p")).count() == 180


def test_captures_of_one_page(spark):
    rows = [(1, "http://a.b/c", "<p>old"), (1, "http://a.b/c", "<p>new"), (1, "http://a.b/c", "<p>new")]
    got = warc.derivatives(spark.createDataFrame(rows, "page_id bigint, url string, html string")).toPandas()
    assert len(got) == 3 and got.response_id.nunique() == 2 and (got.payload_digest.nunique(), got.text_digest.nunique()) == (2, 2)


# The pipeline, stage by stage


def test_pipeline_by_hand(spark):
    import corpus_pipeline
    import tiktoken

    docs, own = (spark.read.parquet(f"{D}/{t}.parquet") for t in ("documents", "labels"))
    out = {}
    now = docs
    for name, stage in corpus_pipeline.STAGES:
        now = spark.createDataFrame(stage(spark, now, D).toPandas(), None if name == "byte_bpe" else docs.schema)
        out[name] = now.toPandas().set_index("doc_id").sort_index()
    first = docs.toPandas().set_index("doc_id").sort_index()
    g = toxicity.fit(docs, own)
    clean = first[[g.score(t) < 0.7 for t in first.text]]
    assert out["toxicity"].index.tolist() == clean.index.tolist()
    frame = lambda x: spark.createDataFrame(x.reset_index()[docs.columns], docs.schema)
    keys = quality.resample(frame(clean), own).toPandas().set_index("doc_id")
    good = clean[clean.index.isin(keys[keys.kept].index)]
    assert out["quality"].index.tolist() == good.index.tolist()
    prints = [simhash.text_fingerprint(t.encode()) for t in good.text]
    ids, group = good.index.tolist(), list(range(len(good)))
    for _ in ids:
        new = [min(group[b] for b in range(len(ids)) if (prints[a] ^ prints[b]).bit_count() <= 3) for a in range(len(ids))]
        if new == group:
            break
        group = new
    single = good[[ids[g] == i for g, i in zip(group, ids, strict=True)]]
    assert out["near_copies"].index.tolist() == single.index.tolist()
    drawn = mixing.report(frame(single)).toPandas()
    mixed = single[single.index.isin(drawn[drawn.kept].doc_id)]
    assert out["mixing"].index.tolist() == mixed.index.tolist()
    ref = tiktoken.Encoding("own", pat_str=vocab.PATTERN, mergeable_ranks=bpe.read_ranks(vocab.path("byte_bpe_multi_50k.tiktoken")), special_tokens={})
    last = out["byte_bpe"]
    assert last.index.tolist() == mixed.index.tolist()
    for t, sha, decoded in zip(mixed.text, last.ids_sha256, last.decoded_sha256, strict=True):
        assert sha == hashlib.sha256(np.array(ref.encode_ordinary(t), "<u4").tobytes()).hexdigest() and decoded == hashlib.sha256(t.encode()).hexdigest()
    assert isinstance(pd.Series(last.n_tokens).sum(), np.integer)
