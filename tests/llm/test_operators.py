"""The ten operators against brute force, exact round trips and held-out labels; and their edge cases."""

import base64
import hashlib
import random
import struct
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from shapefuse.llm import chat, cluster, decontam, exactdup, langid, mixing, neardup, quality, sharding, textbytes, toxicity, warc
from shapefuse.llm.queries import oracle_sql, queries

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts, ids=None, source="s"):
    rows = [(i if ids is None else ids[i], t, "en", source if isinstance(source, str) else source[i], None) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def real(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet")


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def test_words_match_regular_expressions():
    import re

    texts = ["", None, "a", "  A bB\t\x0bc\n", "é-ü x9Z", "日本 語", "x" * 5000, "Aé b"]
    for inside, pattern in ((textbytes.NOT_SPACE, r"[^\x20\x09-\x0D]+"), (textbytes.ALNUM, r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")):
        for limit in (3, 1 << 18):
            seen = {}
            for first, end, raw, at in textbytes.blocks(pa.array(texts), limit):
                w = textbytes.words(raw, at, inside)
                for r in range(first, end):
                    t = re.sub("[A-Z]", lambda m: m[0].lower(), texts[r] or "")
                    got = [bytes(textbytes.FOLD[raw[a:b]]).decode() for a, b in zip(w.start[w.rows[r - first] : w.rows[r - first + 1]], w.end[w.rows[r - first] : w.rows[r - first + 1]])]
                    assert got == re.findall(pattern, t)
                    for g, h in zip(got, w.hash[w.rows[r - first] : w.rows[r - first + 1]]):
                        assert seen.setdefault(g, h) == h
            assert len(set(seen.values())) == len(seen)


# 1, 2, 10 ---------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("module, column", [(toxicity, "toxic"), (quality, "quality")])
def test_classifiers(spark, sf, real, labels, module, column):
    query = {"toxic": "op1_toxicity", "quality": "op10_quality"}[column]
    out = queries()[query](spark, sf)
    got = out.join(labels, "doc_id").toPandas()
    assert out.count() == real.count() and out.where("score IS NULL OR score < 0 OR score > 1").isEmpty()
    least = 0.3 if column == "toxic" else 0.7
    assert ((got.score >= least).astype(int) == got.predicted).all()
    assert all(h == (zlib.crc32(str(d).encode()) % 4 == 2) for d, h in zip(got.doc_id, got.held_out))
    assert (got.predicted == got[column]).mean() > 0.85


def test_classifier_edges(spark, real, labels):
    odd = docs(spark, [None, "", "x", "word " * 20000], ids=[1, 1, None, 4])
    none = labels.limit(0)
    for op in (toxicity.op1_toxicity, quality.op10_quality):
        assert op(odd, labels).count() == 4 and op(odd, none).count() == 4 and op(odd.limit(0), labels).count() == 0
    one = labels.withColumn("quality", F.lit(1)).withColumn("toxic", F.lit(0))
    assert quality.op10_quality(real, one).where("predicted = 0").isEmpty()
    assert toxicity.op1_toxicity(real, one).where("predicted = 1").isEmpty()
    clash = real.withColumn("score", F.lit("x"))
    assert "score" in quality.score_documents(clash, quality.train(real, labels)).columns
    assert set(quality.keep_good(real, labels).columns) == set(real.columns)


def test_nonnegative_risk_learns_from_positives_alone():
    rng = np.random.default_rng(0)
    truth = rng.random(4000) < 0.2
    held = np.where(truth, 0, np.where(rng.random(4000) < 0.5, 1, -1))
    x = toxicity.Presence(np.flatnonzero(held >= 0), held[held >= 0], 4000, 2)
    positive = (truth & (rng.random(4000) < 0.3)).astype(float)
    model = toxicity.PositiveUnlabelled(np.array([5, 9], np.uint64), 0.2).fit(x, positive, np.ones(4000))
    p = lambda x: 1 / (1 + np.exp(-(model.bias + sum(model.weight[i] for i in x))))
    assert p([0]) > 0.7 and p([1]) < 0.1 and p([]) < 0.1


def test_pairwise_ranking():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(500, 3))
    y = (x[:, 0] + 0.1 * rng.normal(size=500) > -1).astype(int)
    model = quality.BradleyTerry(x, y)
    assert ((model.score(x) >= quality.KEEP).astype(int) == y).mean() > 0.95


def test_language(spark, sf, real):
    got = langid.op2_langid(real).join(real.select("doc_id", "lang"), "doc_id").toPandas()
    assert (got.lang == got.lang_pred)[got.held_out].mean() > 0.95
    odd = docs(spark, [None, "", "12 !?", "der die das und nicht"])
    trees = langid.train(real)
    assert [r.lang_pred for r in langid.identify(odd, trees).orderBy("doc_id").collect()] == ["und", "und", "und", "de"]
    assert langid.op2_langid(odd.limit(0)).count() == 0


def test_code_lengths_are_exact():
    texts = {"x": ["abab", "abc"], "y": ["ba"]}
    trees = langid.ContextTrees(texts, depth=2)

    def length(corpus, text):
        seen = sorted(set("".join(sum(texts.values(), []))))
        total = 0.0
        for i, c in enumerate(text):
            spent, left, done = 0.0, set(seen) | {"#"}, False
            for d in (2, 1, 0):
                if d > i:
                    context = "\0" * (d - i) + text[:i]
                else:
                    context = text[i - d : i]
                n = {}
                for t in corpus:
                    p = "\0\0" + t
                    for j in range(2, len(p)):
                        if p[j - d : j] == context:
                            n[p[j]] = n.get(p[j], 0) + 1
                n = {k: v for k, v in n.items() if k in left}
                if not n:
                    continue
                if c in n:
                    spent -= np.log(n[c] / (sum(n.values()) + len(n)))
                    done = True
                    break
                spent -= np.log(len(n) / (sum(n.values()) + len(n)))
                left -= set(n)
            total += spent if done else spent + np.log(256 - len(seen) + len(left) - 1)
        return total

    for text in ("abab", "cab", "zz", "b", "bca"):
        got = trees.code_lengths(pa.array([text]))[0]
        assert np.allclose(got, [length(texts[k], text) for k in trees.languages], rtol=1e-5), text


# 3, 4 -------------------------------------------------------------------------------------------------------------


def test_near_duplicates(spark, sf, real):
    for width in (2, 5):
        assert rows(neardup.near_duplicates(real, width)) == sorted(neardup.brute_force([(r.doc_id, r.text) for r in real.collect()], width), key=repr)


def test_near_duplicates_in_one_group(spark):
    rnd = random.Random(1)
    base = [f"w{i}" for i in range(60)]
    texts = []
    for _ in range(500):
        w = base[:]
        for _ in range(rnd.randint(0, 12)):
            w[rnd.randrange(60)] = f"v{rnd.randrange(200)}"
        texts.append(" ".join(w))
    texts += texts[:50] + [None, "", " \t", "one", "one", "a b", "a c"]
    df = docs(spark, texts)
    want = sorted(neardup.brute_force(list(enumerate(texts)), 2), key=repr)
    assert rows(neardup.near_duplicates(df, 2)) == want


def test_near_duplicate_edges(spark):
    repeated = docs(spark, ["a b c", "a b c", None, "a b c"], ids=[3, 3, None, None])
    got = rows(neardup.op3_near_dedup(repeated))
    assert (3, 2, 3, True) in got and len(got) == 4 and all(r[3] for r in got)
    assert neardup.op3_near_dedup(repeated.limit(0)).count() == 0
    kept = neardup.keep_one(docs(spark, ["a b c d e f", "A b c d e f", "x"]).withColumn("kept", F.lit(1)))
    assert sorted(r.doc_id for r in kept.collect()) == [0, 2] and "kept" in kept.columns


def test_components_by_shuffles(spark):
    rnd = random.Random(2)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(400, 440)]
    df = spark.createDataFrame(edges, "a long, b long")
    assert rows(cluster.components(df)) == rows(cluster.components(df, local_edges=0))
    assert cluster.components(df.limit(0), local_edges=0).count() == 0


def test_estimate_is_corrected(spark):
    a, b = [{str(i) for i in range(s, s + 1000)} for s in (0, 250)]  # similarity 0.6
    sig = {r.doc_id: r.sig for r in spark.createDataFrame([(0, " ".join(sorted(a))), (1, " ".join(sorted(b)))], "doc_id long, text string").mapInArrow(neardup.signatures(1), neardup.SIGNED).collect()}
    df = spark.createDataFrame([(sig[0], sig[1])], "x array<long>, y array<long>")
    got = df.select(neardup.similarity_estimate(neardup.equal_values(F.col("x"), F.col("y")))).first()[0]
    assert abs(got - 0.6) < 0.15


def test_exact_dedup(spark):
    texts = ["a  b", "a b", "a\t\nb", " a b", None, "", "a b ", "ab"] + ["same text"] * 3000
    df = docs(spark, texts).withColumn("keep_id", F.lit("x")).repartition(6)
    got = {r.doc_id: r for r in exactdup.dedupe(df).collect()}
    norm = lambda t: __import__("re").sub(r"[\x20\x09-\x0D]+", " ", t or "")
    for i, t in enumerate(texts):
        same = [j for j, u in enumerate(texts) if norm(u) == norm(t)]
        assert (got[i].keep_id, got[i].group_size, got[i].kept, got[i].text_sha256) == (same[0], len(same), same[0] == i, hashlib.sha256(norm(t).encode()).hexdigest())


def test_exact_dedup_edges(spark):
    df = docs(spark, ["x", "x", "x", "y", "y"], ids=[2, 2, None, None, None])
    assert rows(exactdup.op4_exact_dedup(df).select("doc_id", "keep_id", "group_size", "kept")) == [(2, 2, 3, True), (2, 2, 3, True), (None, 2, 3, False), (None, None, 2, True), (None, None, 2, True)]
    assert exactdup.op4_exact_dedup(df.limit(0)).count() == 0


def test_trie_spills_whole_subtrees():
    rnd = random.Random(4)
    trie, want = exactdup.RadixTrie(), {}
    for i in range(3000):
        body = rnd.choice(["", "a", "ab", "abc" * 50, "abd" * 50, str(rnd.randrange(400))]).encode()
        key = struct.pack(">qq", rnd.choice([-5, 7, 7 << 50]), len(body)) + body
        trie.insert(key, i, 1, "d")
        first, n = want.get(key, (i, 0))
        want[key] = (first, n + 1)
    got = {}
    while trie.children:
        for key, (owner, copies, _) in trie.take(trie.largest()):
            assert key not in got
            got[key] = (owner, copies)
    assert got == want and trie.size() == 0


# 5, 7 -------------------------------------------------------------------------------------------------------------


def test_mixing(spark):
    rnd = random.Random(6)
    texts = ["w " * rnd.randint(1, 30) for _ in range(600)]
    source = ["big" if i < 400 else f"s{i % 7}" if i % 11 else None for i in range(600)]
    df = docs(spark, texts, source=source)
    for target, budget in ((mixing.Target(entropy=0.9), None), (mixing.Target(entropy=1.0), 5000), (mixing.Target(repeats=2.0), 9000)):
        sizes = mixing.source_sizes(df)
        total = budget or sum(len(t.split()) for t in texts)
        exponent = mixing.solve_exponent(sizes, target, total)
        drawn = mixing.mix_sources(df, target, budget)
        hashes = {(r.doc_id, e): h for r in df.select("doc_id", *[F.xxhash64("doc_id", "text", F.lit(e), F.lit(5)).alias(f"h{e}") for e in range(9)]).collect() for e, h in enumerate(r[1:])}
        want = mixing.brute_force([(i, source[i], len(texts[i].split())) for i in range(600)], exponent, total, lambda d, e: hashes[d, e])
        assert sorted(map(repr, want)) == sorted(repr((r.doc_id, r.source, r.epoch)) for r in drawn.collect())
    shares = {r.source: r.tokens for r in sizes.collect()}
    p = np.array(list(shares.values()), float) ** mixing.solve_exponent(sizes, mixing.Target(entropy=0.9), total)
    p /= p.sum()
    assert abs(-(p * np.log(p)).sum() / np.log(len(p)) - 0.9) < 1e-6


def test_mixing_edges(spark, real):
    assert mixing.op5_mixing(real.limit(0)).count() == 0
    assert mixing.op5_mixing(real).select("doc_id").distinct().count() <= real.count()
    clash = real.withColumn("epoch", F.lit("x")).withColumn("draw", F.lit(1))
    assert dict(mixing.mix_sources(clash).dtypes)["epoch"] == "int"
    few = docs(spark, [None, "", "a b"], ids=[1, 1, None])
    assert mixing.op5_mixing(few).count() == 3


def test_sharding(spark, sf, real):
    got = queries()["op7_sharding"](spark, sf).toPandas()
    text = {r.doc_id: r.text for r in real.collect()}
    assert sorted(got.doc_id) == sorted(text)
    for r in got.itertuples():
        raw = (text[r.doc_id] or "").encode()
        assert (r.size, r.text_crc32) == (len(raw) + 1, zlib.crc32(raw))
    assert got.grown_shard.isna().all() and set(got.law) == {"bytes"}
    for _, g in got.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))
    total, before = got["size"].sum(), 0
    for r in got.sort_values("doc_id").itertuples():
        assert r.shard == min(7, before * 8 // total)
        before += r.size


def test_sharding_edges(spark):
    df = docs(spark, [None, "", "x", "x" * 100, "x"], ids=[5, 5, None, 7, 5]).withColumn("shard", F.lit("y"))
    out = sharding.shard_by_bytes(df)
    assert out.count() == 5 and dict(out.dtypes)["shard"] == "int" and sum(r.bytes for r in sharding.shard_report(out).collect()) == 107
    assert sharding.shard_by_bytes(df.limit(0)).count() == 0
    assert sharding.op7_sharding(docs(spark, ["a"] * 50, ids=[3] * 50)).groupBy("shard").count().count() == 8


# 6 ----------------------------------------------------------------------------------------------------------------


def pages(spark, html, ids=None):
    return spark.createDataFrame([(i if ids is None else ids[i], f"http://x/{i}", h) for i, h in enumerate(html)], "page_id long, url string, html string")


def test_archives(spark, sf):
    html = [f"<p>{i % 37} {'text ' * (i % 50)}</p>" for i in range(500)] + [None, "", "é", "\r\n\r\nWARC/1.1"]
    out = {r.page_id: r for r in warc.op6_warc(pages(spark, html)).collect()}
    for i, h in enumerate(html):
        raw = (h or "").encode()
        first = next(j for j, g in enumerate(html) if (g or "") == (h or ""))
        r = out[i]
        assert (r.payload_bytes, r.payload_digest, r.error) == (len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), None)
        assert (r.record_type, r.refers_to) == (("response", None) if first == i else ("revisit", first))
    real = spark.read.parquet(f"{sf}/pages.parquet")
    back = warc.read_archives(cluster.cut(warc.write_archives(real))).where("record_type = 'response'").select("record_id", F.decode("payload", "UTF-8").alias("html"))
    assert {r.record_id: r.html for r in back.collect()}.items() <= {f"urn:page:{r.page_id}": r.html for r in real.collect()}.items()


def test_archive_edges(spark):
    df = pages(spark, ["a", "a", "a", "b"], ids=[2, 2, None, None])
    assert rows(warc.op6_warc(df).select("page_id", "record_type", "refers_to")) == [(2, "response", None), (2, "response", None), (None, "response", None), (None, "revisit", 2)]
    assert warc.op6_warc(df.limit(0)).count() == 0
    small = warc.write_archives(pages(spark, ["a", "a"]), min_bytes=2)
    assert warc.read_archives(small).where("record_type = 'revisit'").isEmpty()


def test_archive_files_and_damage(spark, tmp_path):
    samples = [f"<html>{'common words here ' * 40}{i}</html>".encode() for i in range(200)]
    kept = warc.train_dictionary(samples)
    assert kept
    w = warc.ArchiveWriter(kept)
    for i, s in enumerate(samples):
        w.add(warc.build_record(f"urn:page:{i}", "http://x/\r\nEvil: 1", s))
    content = w.close()
    assert struct.unpack_from("<I", content)[0] == warc.DICTIONARY_MAGIC
    got = [warc.parse_record(d) for d, e in warc.frames(content)]
    assert [g["payload"] for g in got] == samples and all(g["error"] is None for g in got)
    assert list(warc.frames(content[:-3]))[-1] == (None, "last frame is cut short")
    assert [e for _, e in warc.frames(content[:20])] == ["leading frame is cut short"]
    good = warc.build_record("urn:page:1", "u", b"abc")
    for bad in (b"x", good[:-1], good.replace(b"Content-Length: 3", b"Content-Length: 4"), good.replace(b"abc", b"abd"), good.replace(b"WARC-Date", b"WARC-Dote")):
        assert warc.parse_record(bad)["error"]
    (tmp_path / "a.warc.zst").write_bytes(content)
    assert warc.read_files(spark, str(tmp_path)).where("error IS NULL").count() == 200
    import zstandard

    plain = b"".join(zstandard.ZstdCompressor().compress(warc.build_record("urn:page:1", "u", b"abc")) for _ in range(2))
    assert len(list(warc.frames(plain))) == 2
    zipped = zstandard.ZstdCompressor().compress(kept)
    again = struct.pack("<II", warc.DICTIONARY_MAGIC, len(zipped)) + zipped + content[8 + len(kept) :]
    assert [d for d, _ in warc.frames(again)] == [d for d, _ in warc.frames(content)]


# 8 ----------------------------------------------------------------------------------------------------------------


def test_decontamination(spark, sf, real):
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    want = decontam.brute_force([(r.doc_id, r.text) for r in real.collect()], [(r.item_id, r.text) for r in bench.collect()])
    assert rows(decontam.op8_decontamination(real, bench)) == sorted(want, key=repr) and any(r[5] for r in want)


def test_decontamination_edges(spark, monkeypatch):
    w = [f"w{i}" for i in range(40)]
    items = [(1, " ".join(w[:15])), (2, "the"), (3, "X-y Z"), (4, None), (5, "..."), (6, " ".join(w[:15])), (7, " ".join(w[20:30])), (None, "lone word")]
    texts = [" ".join(w), "THE end", "x y,z", "x y", None, "", " ".join(w[1:11]), " ".join(w[20:29]), "w0 " * 30, "a lone word", "été the " * 3]
    bench = spark.createDataFrame(items, "item_id long, text string")
    df = docs(spark, texts)
    want = sorted(decontam.brute_force(list(enumerate(texts)), [(i, t) for i, t in items if i is not None] + [("", None)]), key=repr)
    got = rows(decontam.op8_decontamination(df, bench.where("item_id IS NOT NULL")))
    assert got == want
    monkeypatch.setattr(cluster, "HEAVY_ROWS", 1)  # every token and text counts as hot
    monkeypatch.setattr(decontam, "BROADCAST_DIGESTS", 0)
    assert rows(decontam.op8_decontamination(df.unionByName(df), bench.where("item_id IS NOT NULL"))) == sorted(want * 2, key=repr)
    left = sorted(r.doc_id for r in decontam.decontaminate(df, bench.where("item_id IS NOT NULL")).collect())
    assert left == sorted(r[0] for r in want if not r[5])
    assert decontam.op8_decontamination(df, bench.limit(0)).where("contaminated").isEmpty()
    assert decontam.op8_decontamination(df.limit(0), bench).count() == 0
    assert decontam.find_windows(df, bench).where("doc_id = 9").first().found["items"] == ["null"]
    clash = df.withColumn("found", F.lit(1)).withColumn("_found", F.lit(1))
    assert "found" in decontam.decontaminate(clash, bench).columns


# 9 ----------------------------------------------------------------------------------------------------------------


def thread(spark, turns, conv=1):
    return spark.createDataFrame([(conv, t, "user", x) for t, x in turns], "conv_id long, turn long, role string, text string")


def test_quotes_link_to_what_they_quote(spark):
    df = thread(spark, [(0, "Where is it?\nI looked."), (1, "In the  box."), (2, "> where is IT?\n> I looked.\n\nDid you find it"), (3, "On Monday Ann wrote:\n> Did you find it\n>> where is it?\n>> I looked.\nYes\n\n\n\nthanks"), (4, "> never said\nhm")])
    got = {r.turn: r for r in chat.build_conversations(df).collect()}
    assert got[2].content == "Did you find it" and got[3].content == "Yes\n\nthanks" and got[1].content == "In the  box."
    assert [got[t].reply_to for t in range(5)] == [None, 0, 0, 2, 3]
    assert [(got[t].n_quotes, got[t].n_linked) for t in range(5)] == [(0, 0), (0, 0), (1, 1), (2, 2), (1, 0)]
    assert [got[t].position for t in range(5)] == list(range(5))


def test_conversation_order(spark):
    rnd = random.Random(8)
    turns = [(rnd.randrange(400), f"m{rnd.randrange(5)}") for _ in range(900)] + [(None, "x"), (3, None), (3, None)]
    df = thread(spark, turns).unionByName(thread(spark, turns[:20], None)).repartition(5)
    got = chat.build_conversations(df).collect()
    assert sum(r.copies for r in got) == df.count()
    for conv in (1, None):
        own = sorted((r for r in got if r.conv_id == conv), key=lambda r: r.position)
        assert [r.position for r in own] == list(range(len(own)))
        assert [r.turn for r in own] == sorted((r.turn for r in own), key=lambda t: -1 if t is None else t)
        before = None
        for t in sorted({r.turn for r in own if r.turn is not None}):
            assert {r.reply_to for r in own if r.turn == t} == {before}
            before = t


def test_chat_edges(spark, sf):
    df = spark.read.parquet(f"{sf}/conversations.parquet")
    assert chat.op9_chat(df).count() == df.count() and chat.op9_chat(df.limit(0)).count() == 0
    assert chat.op9_chat(df.withColumn("content", F.lit(1)).withColumn("uid", F.lit(2))).count() == df.count()
    plan = chat.op9_chat(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Cartesian" not in plan


# All ---------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_twin(spark, sf, name):
    import duckdb

    c = duckdb.connect()
    for t in ("documents", "pages", "benchmark", "labels", "conversations"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = queries()[name](spark, sf)
    want = c.sql(oracle_sql()[name])
    columns = sorted(df.columns)
    at = [want.columns.index(x) for x in columns]
    assert sorted(repr([r[x] for x in columns]) for r in df.collect()) == sorted(repr([r[i] for i in at]) for r in want.fetchall())


def test_pipeline(spark, sf, real, labels):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, sf).collect()
    expect = quality.keep_good(real, labels)
    expect = neardup.keep_one(expect)
    expect = decontam.decontaminate(expect, spark.read.parquet(f"{sf}/benchmark.parquet"))
    ids = {r.doc_id for r in expect.collect()}
    mixed = sorted(r.doc_id for r in mixing.mix_sources(expect).collect())
    assert sorted(r.doc_id for r in out) == mixed and set(mixed) <= ids and len(set(mixed)) > 0.9 * len(ids)
    for k in range(8):
        assert sorted(r.slot for r in out if r.shard == k) == list(range(sum(r.shard == k for r in out)))
    assert [n for n, _ in corpus_pipeline.STAGES][1] == "minhash_near_dedup"


def test_native_operators_run_no_python(spark, sf, real):
    for df in (mixing.op5_mixing(real), sharding.op7_sharding(real)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert not any(x in plan for x in ("Python", "Pandas", "Arrow", "Cartesian"))


def test_chat_twin_on_quotes(spark):
    import duckdb

    rnd = random.Random(9)
    said = ["Where is it?\nI looked.", "In the  box.\n\nOr not", "yes", "A é\tB"]
    turns = []
    for t in range(60):
        body = rnd.choice(said)
        for _ in range(rnd.randrange(3)):
            mark = ">" * rnd.randint(1, 3) + rnd.choice(["", " "])
            body = "\n".join(mark + x for x in rnd.choice(said).split("\n")) + "\n" + rnd.choice(["On day Ann wrote:\n", "", "\n\n\n"]) + body
        turns.append((t, body))
    df = thread(spark, turns)
    c = duckdb.connect()
    c.register("conversations", pa.Table.from_pylist([r.asDict() for r in df.collect()]))
    want = c.sql(chat.OP9_SQL)
    out = chat.op9_chat(df)
    columns = sorted(out.columns)
    assert sorted(want.columns) == columns
    at = [want.columns.index(x) for x in columns]
    assert sorted(repr([r[x] for x in columns]) for r in out.collect()) == sorted(repr([r[i] for i in at]) for r in want.fetchall())


def test_mixing_meets_entropy_below_that_of_the_corpus(spark, sf, real):
    sizes = mixing.source_sizes(real).collect()
    balanced = spark.createDataFrame([("a", 5, 1000), ("b", 5, 1010), ("c", 5, 990), (None, 5, 1005)], "source string, docs long, tokens long")
    for table, goal in ((spark.createDataFrame(sizes, "source string, docs long, tokens long"), 0.5), (balanced, 0.98), (balanced, 0.6)):
        exponent = mixing.solve_exponent(table, mixing.Target(entropy=goal), 4005)
        p = np.array([r.weight for r in mixing.weights(table, exponent, 4005).collect()])
        assert exponent > 1 and abs(-(p * np.log(p + 1e-300)).sum() / np.log(len(p)) - goal) < 1e-6
    with pytest.warns(UserWarning):
        alike = balanced.withColumn("tokens", F.lit(7).cast("long"))
        mixing.solve_exponent(alike, mixing.Target(entropy=0.5), 28)


def test_mixing_quotas_lose_no_token(spark):
    rnd = random.Random(3)
    for n in (3, 20, 49):
        sizes = [rnd.randint(1, 10**6) for _ in range(n)]
        table = spark.createDataFrame([(str(i), 1, t) for i, t in enumerate(sizes)], "source string, docs long, tokens long")
        assert all(r.quota == r.tokens for r in mixing.weights(table, 1.0, sum(sizes)).collect())
        assert all(r.quota == 1000 for r in mixing.weights(table, 0.0, 1000 * n).collect())


def test_nested_replies_and_partial_quotes_link(spark):
    turns = [
        (0, "A text"),
        (1, "B text"),
        (2, "one\ntwo\nthree\n\nfour\n\nfive"),
        (3, "> B text\n> On Mon A wrote:\n> > A text\nyes"),
        (4, "> two\n> three\nok"),
        (5, "> one\n> two\n> three\n>\n> four\nok"),
        (6, "> four\n>\n> five\nok"),
        (7, "> one\n> three\nok"),
        (8, "On Mon A wrote:\nwell"),
        (9, "> On Mon A wrote:\n> well\n> > On Tue C wrote:\n> > > two\n> > > three\nok"),
    ]
    for conv in (1, None):
        got = {r.turn: (r.reply_to, r.n_quotes, r.n_linked) for r in chat.build_conversations(thread(spark, turns, conv)).collect()}
        assert got[3] == (1, 2, 2)
        assert [got[t] for t in (4, 5, 6)] == [(2, 1, 1)] * 3
        assert got[7] == (6, 1, 0)
        assert got[9] == (8, 2, 2)


def test_rare_markers_among_many_positives_count(spark):
    rnd = random.Random(5)
    clean = lambda: " ".join(f"{rnd.choice('bcdfgh')}{rnd.choice('aeiou')}{rnd.choice('klmnp')}" for _ in range(12))
    toxic = [f"{clean()} zq{chr(97 + i // 5 % 26)}{chr(97 + i // 130)}{i // 5}" for i in range(1000)]  # a marker in five texts
    df = docs(spark, toxic + [clean() for _ in range(4000)])
    labels = spark.range(5000).where("id < 1000 OR id % 4 = 0").selectExpr("id AS doc_id", "cast(id < 1000 AS int) AS toxic")
    model = toxicity.train(df, labels)
    score = model.score(pa.array(toxic))
    clear = model.score(pa.array([clean() for _ in range(500)]))
    assert (score >= toxicity.TOXIC).mean() > 0.8 and (clear < toxicity.TOXIC).mean() > 0.95
