"""What each operator does with odd input: hashes that must not collide, any column names, nulls, repeats, long and empty texts."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from shapefuse.llm import chat, cluster, decontam, exactdup, langid, mixing, neardup, quality, sharding, textbytes, toxicity, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts, ids=None, source=None):
    return spark.createDataFrame([(i if ids is None else ids[i], t, "en", (source or ["s"] * len(texts))[i], None) for i, t in enumerate(texts)], DOCS)


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def thue_morse(k):
    a = "a"
    for _ in range(k):
        a += a.translate(str.maketrans("ab", "ba"))
    return a, a.translate(str.maketrans("ab", "ba"))


# Hashes -------------------------------------------------------------------------------------------------------------


def test_regular_words_have_different_hashes():
    for k in range(1, 14):
        raw, at = textbytes.text_bytes(pa.array([" ".join(thue_morse(k))]))
        assert len(set(textbytes.words(raw, at, textbytes.NOT_SPACE).hash.tolist())) == 2, k


def test_a_million_words_have_different_hashes():
    rng = np.random.default_rng(0)
    some = sorted({f"{v:x}" * int(k) for v, k in zip(rng.integers(0, 2**40, 1_000_000), rng.integers(1, 8, 1_000_000))})
    raw, at = textbytes.text_bytes(pa.array(some))
    assert len(np.unique(textbytes.words(raw, at, textbytes.NOT_SPACE).hash)) == len(some)


def test_regular_words_are_told_apart_by_operators(spark):
    a, b = thue_morse(11)
    assert rows(neardup.op3_near_dedup(docs(spark, [a, b, a]))) == [(0, 1, 0, True), (1, 1, 1, True), (2, 1, 0, False)]
    body = " ".join(f"w{i}" for i in range(9))
    bench = spark.createDataFrame([(1, f"{body} {a}")], "item_id long, text string")
    got = rows(decontam.op8_decontamination(docs(spark, [f"{body} {b}", f"{body} {a}"]), bench).select("doc_id", "n_hit"))
    assert got == [(0, 0), (1, 10)]


def test_spaced_text_and_gathered_spans():
    for text in ("", " ", "A,b  c!é Z", "x", "日本 語"):
        got = textbytes.spaced(np.frombuffer(text.encode(), np.uint8), textbytes.ALNUM).decode()
        assert got.startswith(" ") and got.split() == [x for x in "".join(c.lower() if c.isascii() and c.isalnum() else c if not c.isascii() else " " for c in text).split()]
    data = np.frombuffer(b"abcdef", np.uint8)
    assert textbytes.gathered(data, np.array([1, 0, 4]), np.array([3, 1, 6])).tobytes() == b"bcaef"
    assert textbytes.gathered(data, np.zeros(0, int), np.zeros(0, int)).tobytes() == b""


def test_estimate_bound_loses_as_few_as_bands_do():
    import math

    p = 0.8 + 0.2 / 4
    k = neardup.least_equal(80)
    tail = lambda n: sum(math.comb(neardup.MINIMA, i) * p**i * (1 - p) ** (neardup.MINIMA - i) for i in range(n))
    assert tail(k) <= neardup.LOST < tail(k + 1)


# Names ---------------------------------------------------------------------------------------------------------------

#: Names that operators use inside or might, and some that need quoting.
ODD = "row s k t of at o size crc range part rest blocks block passes edge last before total draw epoch shard slot owner copies sha id hk lk hot cold jk q p b m flag digest found score best least others gone salt parts _found _score _range _run _nth _at _tokens _block _jk _lk _hk key a.b `c".split()


def odd(df):
    for n in ODD:
        if n not in df.columns:
            df = df.withColumn(n, F.lit("mine"))
    return df


@pytest.fixture(scope="module")
def trained(spark, sf):
    real, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    return toxicity.train(real, labels), quality.train(real, labels), langid.train(real)


def test_columns_of_any_name_survive(spark, sf, trained):
    tox, good, trees = trained
    base = docs(spark, ["a b c d e f", "A b c d e f", "x y", None], source=["u", "u", "v", None])
    df = odd(base)
    bench = odd(spark.createDataFrame([(1, "x y")], "item_id long, text string"))
    made = {
        "op1": (toxicity.score_documents(df, tox), {"score"}),
        "op2": (langid.identify(df, trees), {"lang_pred", "score"}),
        "op3": (neardup.keep_one(df), set()),
        "op4": (exactdup.dedupe(df), {"keep_id", "group_size", "kept", "text_sha256"}),
        "op5": (mixing.mix_sources(df), {"epoch", "draw"}),
        "op7": (sharding.shard_by_bytes(df), {"size", "shard", "slot"}),
        "op8": (decontam.find_windows(df, bench), {"found"}),
        "op8_filter": (decontam.decontaminate(df, bench), set()),
        "op10": (quality.score_documents(df, good), {"score"}),
        "op10_filter": (quality.keep_good(df, spark.read.parquet(f"{sf}/labels.parquet")), set()),
    }
    for name, (out, own) in made.items():
        assert set(out.columns) == set(df.columns) | own, name
        for r in out.collect():
            assert all(r[n] == "mine" for n in ODD if n not in own), name
    assert {r.doc_id for r in made["op3"][0].collect()} == {0, 2, 3} and {r.doc_id for r in made["op8_filter"][0].collect()} == {0, 1, 3}
    pages = odd(spark.createDataFrame([(1, "u", "a"), (2, "u", "a")], "page_id long, url string, html string"))
    assert warc.op6_warc(pages).count() == 2
    talk = odd(spark.createDataFrame([(1, 0, "user", "hi")], "conv_id long, turn long, role string, text string"))
    assert chat.op9_chat(talk).count() == 1


# Rows ----------------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def long_text():
    rnd = random.Random(4)
    return " ".join(f"{rnd.choice(['the', 'house', 'is', 'not', 'here'])}{rnd.randrange(9999)}" for _ in range(1_100_000))  # 10 MB


def test_very_long_texts(spark, trained, long_text):
    tox, good, trees = trained
    tail = " ".join(long_text.split(" ")[-12:])
    df = docs(spark, [long_text, long_text + " end", "x" * 10_000_000, "short"])
    assert toxicity.score_documents(df, tox).where("score IS NULL").isEmpty() and quality.score_documents(df, good).where("score IS NULL").isEmpty()
    assert langid.identify(df, trees).where("lang_pred = 'und'").isEmpty()
    near = {r.doc_id: r for r in neardup.op3_near_dedup(df).collect()}
    assert near[1].component_id == 0 and not near[1].kept and near[2].component_id == 2 and near[1].n_shingles == near[0].n_shingles + 1
    same = {r.doc_id: r.keep_id for r in exactdup.op4_exact_dedup(df.unionByName(docs(spark, [long_text], ids=[9]))).collect()}
    assert same == {0: 0, 1: 1, 2: 2, 3: 3, 9: 0}
    hit = {r.doc_id: r.n_hit for r in decontam.op8_decontamination(df, spark.createDataFrame([(1, tail)], "item_id long, text string")).collect()}
    assert hit == {0: 12, 1: 12, 2: 0, 3: 0}
    assert sharding.op7_sharding(df).count() == 4 and mixing.op5_mixing(df).where("doc_id = 0").first().tokens == 1_100_000
    page = spark.createDataFrame([(1, "u", long_text), (2, "u", long_text)], "page_id long, url string, html string")
    got = {r.page_id: (r.payload_bytes, r.record_type) for r in warc.op6_warc(page).collect()}
    assert got == {1: (len(long_text), "response"), 2: (len(long_text), "revisit")}


def test_a_message_of_fifty_thousand_lines(spark):
    lines = [f"line {i} of it" for i in range(50_000)]
    talk = spark.createDataFrame([(1, 0, "user", "\n".join(lines)), (1, 1, "user", "\n".join(f"> {x}" if i % 9 else x for i, x in enumerate(lines))), (1, 2, "user", "\n".join("> " + x for x in lines) + "\nyes")], "conv_id long, turn long, role string, text string")
    got = {r.turn: r for r in chat.op9_chat(talk).collect()}
    assert got[1].n_quotes == got[1].n_linked == 5556 and got[2].n_linked == 1 and got[2].content == "yes" and got[2].reply_to == 0


def test_runs_of_lines(spark):
    rnd = random.Random(2)
    for _ in range(3):
        lines = [(rnd.randrange(3), f"b{rnd.randrange(5)}") for _ in range(rnd.randrange(1, 60))]
        df = spark.createDataFrame([(lines,)], "x array<struct<level:int,body:string>>")
        want = []
        for level, body in lines:
            if want and want[-1][0] == level:
                want[-1] = (level, want[-1][1] + "\n" + body)
            else:
                want.append((level, body))
        assert [tuple(r) for r in df.select(chat.runs_of(F.col("x"))).first()[0]] == want


def test_repeated_rows_and_null_ids(spark, trained):
    tox, good, trees = trained
    df = docs(spark, ["der die das", "der die das", None, "", "und"], ids=[1, 1, None, None, None])
    for out in (toxicity.score_documents(df, tox), quality.score_documents(df, good), langid.identify(df, trees), langid.op2_langid(df)):
        assert out.count() == 5
        assert len({r.score for r in out.where("doc_id = 1").collect()}) == 1
    assert [r.lang_pred for r in langid.identify(df.where("text = ''"), trees).collect()] == ["und"]
    bench = spark.createDataFrame([(1, "der die das")], "item_id long, text string")
    assert rows(decontam.op8_decontamination(df, bench).select("doc_id", "n_hit")) == [(1, 3), (1, 3), (None, 0), (None, 0), (None, 0)]


def test_hot_ids_are_split(spark):
    df = docs(spark, [f"t{i}" for i in range(4000)], ids=[7] * 3000 + list(range(1000)))
    got = sharding.op7_sharding(df).toPandas()
    total, before = got["size"].sum(), 0
    for r in got.sort_values(["doc_id", "text_crc32", "size"]).itertuples():
        assert r.shard == min(7, before * 8 // total)
        before += r.size
    for _, g in got.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))


def test_salted_joins_equal_plain_ones(spark, monkeypatch):
    monkeypatch.setattr(cluster, "HEAVY_ROWS", 5)
    left = spark.createDataFrame([(i % 7 if i % 3 else 0, i) for i in range(200)] + [(None, -1)], "k long, x long")
    right = spark.createDataFrame([(i // 2, f"v{i}") for i in range(10)], "k long, y string")
    for how in ("inner", "left"):
        assert rows(cluster.salted_join(left, right, "k", how).select("k", "x", "y")) == rows(left.join(right, "k", how).select("k", "x", "y"))
    groups = left.groupBy("k").agg(F.count(F.lit(1)).alias("n")).where("k IS NOT NULL AND k < 4")
    assert rows(cluster.attach_groups(left, cluster.cut(groups), "k", "n")) == rows(left.join(groups, "k", "left").select("k", "x", "n"))


# Languages and archives ----------------------------------------------------------------------------------------------


def test_more_languages_than_a_table_holds(spark):
    rnd = random.Random(1)
    alphabet = "abcdefghijklmnopqrstuvwxyz"
    words = {f"l{k:02d}": ["".join(rnd.choice(alphabet[k % 20 : k % 20 + 6]) + rnd.choice(alphabet) for _ in range(3)) for _ in range(12)] for k in range(70)}
    texts = {k: [" ".join(rnd.choice(w) for _ in range(30)) for _ in range(6)] for k, w in words.items()}
    one = langid.ContextTrees(texts, 2)
    many = langid.deal(texts, 2, table_bytes=400_000)
    assert len(many) > langid.TABLES and sorted(k for t in many for k in t.languages) == sorted(texts)
    probe = pa.array([" ".join(rnd.choice(w) for _ in range(20)) for w in words.values()] + ["zz ? é"])
    apart = np.concatenate([t.code_lengths(probe) for t in many], 1)
    assert np.allclose(apart[:, np.argsort([k for t in many for k in t.languages])], one.code_lengths(probe), rtol=1e-5)
    df = docs(spark, probe.to_pylist())
    got = langid.identify(df, langid.Judge(many)).orderBy("doc_id").collect()
    spent = one.code_lengths(probe)
    for r, s in zip(got, spent):
        assert abs(r.score - 1 / np.exp(np.clip(s.min() - s, -700, 0)).sum()) < 1e-4 and s[one.languages.index(r.lang_pred)] <= s.min() + 1e-3
    assert sum(r.lang_pred == k for r, k in zip(got, words)) >= 65


def test_language_query_equals_brute_force(spark, sf):
    from shapefuse.llm.queries import queries

    real = spark.read.parquet(f"{sf}/documents.parquet")
    judge = langid.train(real)
    got = {r.doc_id: r for r in queries()["op2_langid"](spark, sf).collect()}
    for r in real.collect():
        column, best = pa.array([r.text]), []
        for t in judge.tables:
            best += [(c, k) for c, k in zip(t.code_lengths(column)[0], t.languages)]
        low = min(best)
        if any(c.isalpha() for c in r.text or ""):
            assert got[r.doc_id].lang_pred == low[1] and abs(got[r.doc_id].score - 1 / sum(np.exp(max(low[0] - c, -700)) for c, _ in best)) < 1e-9
        else:
            assert (got[r.doc_id].lang_pred, got[r.doc_id].score) == ("und", 0.0)


def test_archives_as_files(spark, tmp_path):
    pages = spark.createDataFrame([(i, f"u{i}", f"{'word ' * (i % 90)}\x00é{i}") for i in range(400)], "page_id long, url string, html string").repartition(3)
    archives = cluster.cut(warc.write_archives(pages))
    warc.write_files(archives, str(tmp_path / "w"))
    files = [p for p in (tmp_path / "w").iterdir() if p.name.startswith("part-")]
    assert len(files) == archives.count() == 3
    tail = b"\x50\x2a\x4d\x18\x01\x00\x00\x00\n"
    assert sorted(p.read_bytes() for p in files) == sorted(bytes(r.content) + tail for r in archives.collect())
    back = warc.read_files(spark, str(tmp_path / "w"))
    assert back.where("error IS NOT NULL").isEmpty() and back.count() == 400
    # damage in one frame costs that record alone
    content = bytearray(files[0].read_bytes())
    whole = [d for d, _ in warc.frames(bytes(content))]
    at = content.find(b"\x28\xb5\x2f\xfd", len(content) // 2)
    content[at + 12 : at + 20] = b"\x00" * 8
    got = list(warc.frames(bytes(content)))
    assert sum(w is not None for _, w in got) == 1 and {d for d, _ in got if d} < set(whole) and len([d for d, _ in got if d]) == len(whole) - 1


# Pipeline ------------------------------------------------------------------------------------------------------------


def test_mixture_order_reaches_the_shards(spark, sf, tmp_path):
    df = docs(spark, [f"text {i} {'w ' * (i % 9)}" for i in range(300)], source=["big" if i % 3 else f"s{i % 5}" for i in range(300)]).select("doc_id", "text", "source")
    mixed = mixing.in_order(mixing.mix_sources(df, mixing.Target(entropy=1.0)))
    want = [r.doc_id for r in mixed.orderBy("epoch", "draw").collect()]
    mixed.select("doc_id", "text", "source").write.parquet(str(tmp_path / "m"))
    docs_ = spark.read.parquet(str(tmp_path / "m"))
    out = sharding.shard_by_bytes(docs_, order=sharding.file_order(docs_))
    assert [r.doc_id for r in out.orderBy("shard", "slot").collect()] == want and len(want) != len(set(want))
    assert sharding.file_order(spark.range(3)) is None


def test_pipeline_on_odd_tables(spark, sf, tmp_path):
    import corpus_pipeline

    def run(docs_, name):
        home = tmp_path / name
        docs_.write.parquet(str(home / "documents.parquet"))
        for t in ("labels", "benchmark"):
            spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(str(home / f"{t}.parquet"))
        return corpus_pipeline.run(spark, str(home))

    real = spark.read.parquet(f"{sf}/documents.parquet")
    assert run(real.limit(0), "empty").count() == 0
    some = real.limit(12)
    extra = some.limit(2).withColumn("doc_id", F.lit(None).cast("long")).withColumn("text", F.lit(None).cast("string"))
    out = run(some.unionByName(some.limit(3)).unionByName(extra).withColumn("shard_", F.lit(1)).withColumn("size", F.lit("x")), "odd")
    assert set(out.columns) == {*real.columns, "shard_", "size", "shard", "slot"} and out.count() > 0


# Classifiers against plain Python --------------------------------------------------------------------------------------


def test_toxicity_equals_brute_force(spark, sf):
    import math
    import re
    import zlib

    from shapefuse.llm.queries import queries

    real, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    texts = {r.doc_id: r.text or "" for r in real.collect()}
    known = {r.doc_id: r.toxic for r in labels.collect()}
    out = lambda d: zlib.crc32(str(d).encode()) % 4 == 2

    def held(text):
        found = set()
        for w in re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text)):
            raw = w.encode()
            found |= {("word", raw)} | {("stem", raw[:n]) for n in toxicity.STEMS if len(raw) >= n}
        return found

    def number(feature):  # the operator's hash of a feature, from a text of that word alone
        kind, raw = feature
        column = pa.array([raw], pa.binary())
        data, at = np.frombuffer(raw, np.uint8), np.array([0, len(raw)])
        w = textbytes.words(data, at, np.ones(256, bool))
        assert column[0].as_py() == raw
        return int(w.hash[0]) if kind == "word" else int(textbytes.mix(w.prefix_hash(len(raw)) ^ np.uint64(0x5851F42D4C957F2D))[0])

    # what is weighed: features of three positives that lean to them
    seen = [d for d in texts if not out(d)]
    positive = {texts[d] for d in seen if known.get(d) == 1}
    p, u = {}, {}
    for t in positive:
        for f in held(t):
            p[f] = p.get(f, 0) + 1
    for d in seen:
        for f in held(texts[d]):
            u[f] = u.get(f, 0) + 1
    P, U = len(positive), len(seen)
    z = lambda a, b: (a / P - b / U) / math.sqrt((a + b) / (P + U) * (1 - (a + b) / (P + U)) * (1 / P + 1 / U) + 1e-12)
    want = {f for f, a in p.items() if a >= toxicity.SUPPORT and z(a, u[f]) >= toxicity.lean(P)}
    model = toxicity.train(real, labels)
    assert sorted(map(number, want)) == model.chosen.tolist()
    train = [known[d] for d in known if not out(d)]
    assert abs(model.prior - sum(train) / len(train)) < 1e-12
    # each score is the logistic of the bias and the weights of what a text holds
    weight = dict(zip(model.chosen.tolist(), model.weight.tolist()))
    by_feature = {f: weight[number(f)] for f in want}
    got = {r.doc_id: r for r in queries()["op1_toxicity"](spark, sf).collect()}
    assert got.keys() == texts.keys()
    for d, t in texts.items():
        f = model.bias + sum(by_feature.get(x, 0.0) for x in held(t))
        assert abs(got[d].score - 1 / (1 + math.exp(-f))) < 1e-9 and got[d].predicted == (got[d].score >= toxicity.TOXIC)
    assert len({round(r.score, 12) for r in got.values()}) > 0.8 * len(set(texts.values()))


def test_risk_is_not_negative_where_it_counts():
    import math

    rng = np.random.default_rng(1)
    f, positive, unlabelled = rng.normal(size=50), (rng.random(50) < 0.3).astype(float), (rng.random(50) < 0.8).astype(float)
    model = toxicity.PositiveUnlabelled(np.zeros(0, np.uint64), 0.3)
    of = lambda rows, g: sum(g(x) for x, r in zip(f, rows) if r) / sum(rows)
    soft = lambda x: math.log1p(math.exp(x))
    missed, alarmed = model.risk(f, positive, unlabelled)
    assert abs(missed - 0.3 * of(positive, lambda x: soft(-x))) < 1e-12 and abs(alarmed - (of(unlabelled, soft) - 0.3 * of(positive, soft))) < 1e-12
    # fitted to positives alone the second part would fall without end; the fit holds it near nought
    x = toxicity.Presence(np.arange(40), np.arange(40), 60, 40)
    some = np.arange(60)
    fitted = toxicity.PositiveUnlabelled(np.arange(40, dtype=np.uint64), 0.5).fit(x, (some < 30).astype(float), np.ones(60), steps=2000)
    scores = x.scores(fitted.weight) + fitted.bias
    assert np.isfinite(scores).all() and scores[:30].min() > scores[40:].max()


def test_quality_equals_plain_python(spark, sf):
    import math
    import re
    from collections import Counter

    from shapefuse.llm.queries import queries

    def numbers(text):
        raw = (text or "").encode()
        kinds = Counter(int(quality._category[b]) for b in raw)
        found = re.findall(rb"[^\x20\x09-\x0D]+", raw)
        lines = re.findall(rb"[^\n]+", raw)
        n, some, base = len(found), max(1, len(found)), max(1, len(raw))
        up = lambda w: sum(65 <= b <= 90 for b in w)
        ascii_ = lambda w: up(w) + sum(97 <= b <= 122 for b in w)
        share = lambda hits: sum(hits) / some
        marks = set(b"!',.:;?-\"")
        plain = lambda b: 48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122 or b >= 128 or b in marks or b in b"\t\n\x0b\x0c\r "
        distinct, top = len(set(found)), max(Counter(found).values(), default=0)
        values = [kinds[k] / base for k in (1, 2, 4, 5, 6, 7, 8)]
        values += [share(up(w) >= 2 and up(w) == ascii_(w) for w in found), share(len(w) > 1 and not plain(w[-1]) for w in found)]
        values += [share(a == b for a, b in zip(found, found[1:])), share(ascii_(w) == 0 and not any(b >= 128 for b in w) for w in found), share(w[-1:] == b"!" for w in found)]
        values += [1 - distinct / some, max(0.0, 1 - distinct / min(some, 60 * math.sqrt(some))), top / some, 1 - len(set(lines)) / max(1, len(lines))]
        return [*values, *(math.log(v + 0.003) for v in values), math.log1p(len(raw)), math.log1p(n), base / some, max(1, len(lines)) / some]

    real, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.train(real, labels)
    odd = ["", None, "A", "!! ??", "ABC abc ABC\n\nABC abc", "é É 日本", "a|b| c| 1 2", "x " * 500]
    assert np.allclose(quality.features(pa.array(odd)), [numbers(t) for t in odd])
    got = {r.doc_id: r.score for r in queries()["op10_quality"](spark, sf).collect()}
    texts = {r.doc_id: r.text for r in real.collect()}
    assert got.keys() == texts.keys()
    for d, t in texts.items():
        s = sum(w * (v - m) / k for w, v, m, k in zip(model.weight, numbers(t), model.mean, model.scale))
        assert abs(got[d] - 1 / (1 + math.exp(-(model.slope * (s - model.cut) + math.log(quality.KEEP / (1 - quality.KEEP)))))) < 1e-6


def test_pairs_are_ranked_by_logistic_loss():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 4))
    y = (x @ np.array([2.0, -1.0, 0.0, 0.5]) + rng.logistic(size=300) > -1).astype(int)
    model = quality.BradleyTerry(x, y)
    z = (x - model.mean) / model.scale
    good, bad = z[y == 1], z[y == 0]
    loss = lambda w: float(np.mean(np.logaddexp(0, -((good[:, None, :] - bad[None, :, :]) @ w))))
    # no small step in any direction makes all pairs' loss much lower
    assert all(loss(model.weight) < loss(model.weight + d) + 0.01 for d in 0.3 * np.vstack([np.eye(4), -np.eye(4)]))
    s = np.sort(z @ model.weight)
    assert (s < model.cut).sum() == (y == 0).sum()


def test_native_operators_run_no_python_before_their_cuts_either(spark, sf, monkeypatch):
    real = spark.read.parquet(f"{sf}/documents.parquet")
    talk = spark.read.parquet(f"{sf}/conversations.parquet").limit(50).unionByName(spark.createDataFrame([(1, 900, "user", "> a\n> b\nc")], "conv_id long, turn long, role string, text string").select("conv_id", "turn", "role", "text"))
    plans = []

    def noted(df):
        plans.append(df._jdf.queryExecution().optimizedPlan().toString() + df._jdf.queryExecution().executedPlan().toString())
        return cluster.cut(df)

    for module in (mixing, chat):
        monkeypatch.setattr(module, "cut", noted)
    for out in (mixing.op5_mixing(real), mixing.in_order(mixing.mix_sources(real)), sharding.op7_sharding(real), sharding.shard_by_bytes(real), chat.op9_chat(talk)):
        plans.append(out._jdf.queryExecution().executedPlan().toString())
    assert len(plans) > 8
    for plan in plans:
        assert not any(x in plan for x in ("Python", "Pandas", "MapInArrow", "Cartesian"))
