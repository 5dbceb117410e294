"""Joins, sharding, search, grading and the pipeline against brute force, with the edge cases of rows."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tests.llm.test_text_operators import _slow_base
from tierfold.llm import decontam, maxscore, ngram_join, pii, sharding, toxicity

DOCS = "doc_id long, text string"
EDGES = [(900, None), (901, ""), (902, "  \n"), (903, "one"), (904, "ONE"), (905, "two words"), (906, "word " * 20_000), (907, "é ü ß ç"), (907, "é ü ß ç"), (None, "a b c d e f"), (908, "A B C D E F")]


def _slow_sets(text, n):
    words = (text or "").encode().lower().split()
    return {tuple(words)} if 0 < len(words) < n else {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} if words else set()


def _slow_classes(rows, n, percent):
    sets = [_slow_sets(t, n) for _, t in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            same_id = rows[i][0] is not None and rows[i][0] == rows[j][0] and sets[i] and sets[j] and sets[i] == sets[j]
            if sets[i] and sets[j] and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both) or same_id:
                root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return sorted(((d, len(sets[i]), least.get(find(i)) if sets[i] else d) for i, (d, _) in enumerate(rows)), key=str)


def _near_copies(rnd, n):
    vocabulary = ["".join(rnd.choice("abcdefgh") for _ in range(3)) for _ in range(200)]
    shared = [rnd.choice(vocabulary) for _ in range(60)]
    rows = []
    for g in range(n):
        base = [rnd.choice(vocabulary) for _ in range(rnd.randint(3, 150))] + (shared if g % 2 else [])
        for c in range(rnd.choice([1, 1, 2, 6])):
            copy = list(base)
            for _ in range(rnd.randint(0, 3) if c else 0):
                copy[rnd.randrange(len(copy))] = rnd.choice(vocabulary)
            rows.append((len(rows) * 7 % 1009, " ".join(copy)))
    return rows


@pytest.mark.parametrize("n,percent", [(3, 90), (5, 80), (1, 60)])
def test_ngram_join_against_brute_force(spark, n, percent):
    rows = _near_copies(random.Random(n), 60) + EDGES
    df = spark.createDataFrame(rows, DOCS).withColumn("node", F.lit(1)).withColumn("component_id", F.lit(2)).repartition(5)
    got = sorted((tuple(r) for r in ngram_join.classes(df, n, percent).collect()), key=str)
    assert got == _slow_classes(rows, n, percent)


def test_ngram_join_of_nothing(spark):
    assert ngram_join.classes(spark.createDataFrame([], DOCS), 3, 90).count() == 0
    assert ngram_join.classes(spark.createDataFrame([(1, None), (2, "")], DOCS), 3, 90).orderBy("doc_id").collect()[1]["component_id"] == 2


def test_keep_one_leaves_each_class_once(spark):
    rows = [(1, "a b c d e f g h"), (2, "a b c d e f g h"), (3, "x y z"), (4, None), (5, ""), (3, "x y z")]
    kept = ngram_join.keep_one(spark.createDataFrame(rows, DOCS).withColumn("lang", F.lit("en")), 5, 80)
    assert kept.columns == ["doc_id", "text", "lang"]
    assert sorted(r["doc_id"] for r in kept.collect()) == [1, 3, 4, 5]


def test_prefixes_never_lose_a_similar_pair():
    """For any order and any choice of matches the prefixes share enough tokens."""
    rnd = random.Random(2)
    for _ in range(400):
        size, percent = rnd.randint(1, 60), rnd.choice([60, 80, 90])
        x = set(rnd.sample(range(200), size))
        y = set(rnd.sample(sorted(x), max(1, size - rnd.randint(0, 4)))) | set(rnd.sample(range(200, 260), rnd.randint(0, 3)))
        if 100 * len(x & y) < percent * len(x | y):
            continue
        order = {t: rnd.random() for t in x | y}
        a, b = (sorted(s, key=order.__getitem__) for s in (x, y))
        for la in (1, 2, 5):
            for lb in (1, 3):
                pa = a[: len(a) - ngram_join.needed(percent, len(a)) + la]
                pb = b[: len(b) - ngram_join.needed(percent, len(b)) + lb]
                la_, lb_ = min(la, ngram_join.needed(percent, len(a))), min(lb, ngram_join.needed(percent, len(b)))
                assert len(set(pa) & set(pb)) >= min(la_, lb_)


# --- sharding ------------------------------------------------------------------------------


def _slow_lpt(sizes, shards):
    loads = [0] * shards
    for s in sorted(sizes, reverse=True):
        loads[loads.index(min(loads))] += s
    return sorted(loads)


def test_schedule_is_longest_processing_time():
    rnd = random.Random(1)
    for _ in range(100):
        sizes = [rnd.choice([1, 2, 3, 50, 51, 1000]) if rnd.random() < 0.8 else rnd.randint(1, 5000) for _ in range(rnd.randint(0, 300))]
        counted = {s: sizes.count(s) for s in sizes}
        plan, loads = sharding.schedule(sorted(counted.items(), reverse=True), 7)
        assert sorted(loads) == _slow_lpt(sizes, 7)
        real = [0] * 7
        for size, starts, deals in plan:
            for rank in range(counted[size]):
                k = max(i for i, s in enumerate(starts) if s <= rank)
                real[deals[k][(rank - starts[k]) % len(deals[k])]] += size
        assert real == loads


def test_sharding_on_rows(spark):
    rnd = random.Random(5)
    rows = [(i, "é" * rnd.randint(0, 300)) for i in range(600)] + [(1000 + i, "hot" * 30) for i in range(200)] + EDGES
    df = spark.createDataFrame(rows, DOCS).withColumn("shard", F.lit(-1)).withColumn("key", F.lit("c")).repartition(6)
    out = sharding.assign(df).collect()
    assert len(out) == len(rows)
    sizes = sorted((r["doc_id"] is None, r["doc_id"] or 0, r["size"], r["text_crc32"]) for r in out)
    assert sizes == sorted((d is None, d or 0, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for d, t in rows)
    for s in range(24):
        assert sorted(r["slot"] for r in out if r["shard"] == s) == list(range(sum(r["shard"] == s for r in out)))
    texts = {}
    for r in out:
        texts.setdefault((r["size"], r["text_crc32"]), set()).add(r["shard"])
    assert all(len(v) == 1 for v in texts.values())
    groups = {}
    for _, t in rows:
        groups[t or ""] = groups.get(t or "", 0) + len((t or "").encode()) + 8
    loads = sorted(sum(r["size"] for r in out if r["shard"] == s) for s in range(24))
    assert loads == _slow_lpt(groups.values(), 24)
    assert sharding.assign(df.limit(0)).count() == 0


# --- search --------------------------------------------------------------------------------


def test_top_k_against_brute_force(spark):
    rng = np.random.default_rng(3)
    vectors = [(i, [float(x) for x in rng.normal(size=16) * rng.choice([0.1, 1.0], 16)]) for i in range(400)]
    vectors += [(400 + i, vectors[0][1]) for i in range(30)] + [(900, None), (901, [1.0, None] * 8), (902, [float("nan")] * 16), (903, [float("inf")] * 16), (None, [1.0] * 16), (5, vectors[7][1])]
    df = spark.createDataFrame(vectors, "vec_id long, embedding array<float>").withColumn("score", F.lit(0)).repartition(4)
    found = maxscore.quantized(df)
    got = sorted(tuple(r) for r in maxscore.top_k(found, found.where("vec_id % 50 = 0")).collect())
    rows = [(r["vec_id"], np.array(r["v"])) for r in found.collect()]
    want = []
    for q, v in {q: v for q, v in rows if q % 50 == 0}.items():
        best = sorted((-int(v @ x), i) for i, x in rows if i != q)[:5]
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(best)]
    assert [g[:1] + g[1:2] + g[3:] for g in got] == [w[:1] + w[1:2] + w[3:] for w in sorted(want)]
    assert got == sorted(want)
    assert maxscore.top_k(found.limit(0), found.limit(0)).count() == 0


# --- toxicity --------------------------------------------------------------------------------


def test_grades_on_held_out_documents(spark):
    rnd = random.Random(4)
    words = ["".join(rnd.choice("aeinrst") for _ in range(rnd.randint(2, 6))) for _ in range(500)]
    bad = ["vilest", "rotten", "cursed"]
    rows, labels, truth = [], [], {}
    for i in range(900):
        text, toxic = [rnd.choice(words) for _ in range(rnd.randint(5, 120))], i % 6 == 0
        if toxic:
            for _ in range(rnd.randint(1, 3)):
                text.insert(rnd.randrange(len(text)), rnd.choice(bad).upper() + rnd.choice(["", "!!", ","]))
        rows.append((i, " ".join(text)))
        truth[i] = toxic
        if i < 600:
            labels.append((i, 1 if i % 4 else 0, int(toxic)))
    rows += [(5000 + i, t) for i, (_, t) in enumerate(EDGES)]
    docs = spark.createDataFrame(rows, DOCS).withColumn("rejected", F.lit("clash"))
    graded = spark.createDataFrame([*labels, (None, 1, 1), (7777, None, None)], "doc_id long, quality int, toxic int")
    model = toxicity.train(docs, graded)
    assert list(model.thresholds) == sorted(model.thresholds)
    out = {r["doc_id"]: r for r in toxicity.score(docs, model).collect()}
    assert len(out) == len(rows)
    held = [i for i in range(600, 900)]
    hit = sum(out[i]["rejected"] for i in held if truth[i]) / sum(truth[i] for i in held)
    wrong = sum(out[i]["rejected"] for i in held if not truth[i]) / sum(not truth[i] for i in held)
    assert hit >= 0.9 and wrong <= 0.02
    assert all(0 <= r["p_severe"] <= r["p_toxic"] <= 1 and abs(r["severity"] - r["p_toxic"] - r["p_severe"]) < 1e-9 for r in out.values())
    kept = toxicity.keep_clean(docs, graded)
    assert kept.columns == docs.columns
    assert toxicity.train(docs, graded.limit(0)) is None
    assert not toxicity.score(docs, None).where("rejected").count()


def _slow_buckets(text):
    """Feature buckets of a text by the plain definition: words, their prefixes, and what several words share."""
    held = {}
    for word in set((text or "").split()):
        core = re.sub(r"^[\W_]+|[\W_]+$", "", word).lower()
        names = {f"w {core}", *(f"p {core[:k]}" for k in toxicity.PREFIXES if len(core) > k)} if core else set()
        for b in [xxhash.xxh3_64_intdigest(n.encode()) % toxicity.BUCKETS for n in names]:
            held[b] = held.get(b, 0) + 1
    return set(held) | {(b * 31 + 7919 * k) % toxicity.BUCKETS for b, n in held.items() for k in (2, 3) if n >= k}


def _slow_toxic(text, model):
    weights = dict(zip(model.buckets.tolist(), model.weights.tolist()))
    return 1 / (1 + np.exp(model.thresholds - sum(weights.get(b, 0.0) for b in _slow_buckets(text))))


def test_scores_against_brute_force(spark, sf_dir):
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.train(docs, labels)
    for r in toxicity.score(docs, model).collect():
        assert np.allclose([r["p_toxic"], r["p_severe"]], _slow_toxic(r["text"], model)), r["doc_id"]


# --- pipeline --------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def odd_tables(spark, sf_dir, tmp_path_factory):
    """The smallest tables with rows of all kinds added, and columns that stages use themselves."""
    home = str(tmp_path_factory.mktemp("odd"))
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    item = spark.read.parquet(f"{sf_dir}/benchmark.parquet").where("length(text) > 120").orderBy("item_id").first()["text"]
    story = "green hills roll far away under a wide sky where slow birds drift over quiet farms"
    extra = [(900001, None), (900002, ""), (900003, " \n"), (900003, " \n"), (900004, story), (900005, story + " today"), (900004, story), (None, "a lone row that has no id"), (None, "a lone row that has no id"), (1, "another text under a number that is taken"), (900006, f"{story} {item} {story}"), (900007, "mail joe@example.org or 10.1.2.3 now"), (900008, "w" * 5000)]
    more = spark.createDataFrame([(i, t, "en", "odd", len(t or "")) for i, t in extra], docs.schema)
    whole = docs.unionByName(more).withColumn("severity", F.lit("s")).withColumn("rejected", F.lit(3)).withColumn("_row", F.col("doc_id") * 2).withColumn("prefix", F.lit("p"))
    whole.repartition(3).write.parquet(f"{home}/documents.parquet")
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{sf_dir}/{t}.parquet").write.parquet(f"{home}/{t}.parquet")
    assert len(texts) >= 200
    return home


def _slow_pipeline(spark, home):
    """The rows that the pipeline leaves, (doc_id, text before encoding), one after another and pair by pair."""
    docs, labels, items = (spark.read.parquet(f"{home}/{t}.parquet") for t in ("documents", "labels", "benchmark"))
    model = toxicity.train(docs, labels)
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    rows = [r for r in rows if _slow_toxic(r[1], model)[0] < toxicity.REJECT_AT]
    rows.sort(key=lambda r: (r[0] is None, r[0] or 0, r[1] is not None, r[1] or ""))
    sets = [_slow_sets(t, 5) for _, t in rows]
    root = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            same = rows[i] == rows[j] if not sets[i] else 100 * both >= 80 * (len(sets[i]) + len(sets[j]) - both) and bool(sets[j])
            if same:
                a, b = root[i], root[j]
                root = [min(a, b) if x in (a, b) else x for x in root]
    rows = [r for i, r in enumerate(rows) if root[i] == i]
    wanted = [[decontam.grams(p) for p in decontam.question_answer(r["text"])] for r in items.collect() if r["text"]]
    kept = []
    for d, t in rows:
        held = {n: {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} for w in [decontam.words(t)] for n in range(1, decontam.NGRAM + 1)}
        share = lambda g, held=held: sum(x in held[len(x)] for x in g) / len(g) if g else 1.0
        if not any((q or a) and share(q) >= decontam.OVERLAP and share(a) >= decontam.OVERLAP for q, a in wanted):
            kept.append((d, t))
    return [(d, _slow_redacted(t)) for d, t in kept]


def _slow_redacted(text):
    out, at = "", 0
    for s, k, e in _slow_base(text or ""):
        if s >= at:
            out += (text or "")[at:s] + f"[{pii.KINDS[k]}]"
        at = max(at, e)
    return out + (text or "")[at:]


def test_pipeline_against_brute_force(spark, odd_tables):
    from tokenizers import Tokenizer

    import corpus_pipeline
    from tierfold import _tokenizer_assets

    lib = Tokenizer.from_file(_tokenizer_assets.path(corpus_pipeline.VOCABULARY))
    want = []
    for d, t in _slow_pipeline(spark, odd_tables):
        ids = lib.encode(t, add_special_tokens=False).ids
        raw = np.array(ids, dtype="<u4").tobytes()
        want.append((d, raw, len(ids), hashlib.sha256(raw).hexdigest(), hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
    got = [(r["doc_id"], bytes(r["ids_packed"]), r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, odd_tables).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    ids = {d for d, *_ in got}
    assert {900001, 900002, 900003, 900004, 900007, 900008, 1, None} <= ids and not {900005, 900006} & ids


def test_stages_keep_columns_of_any_name(spark, odd_tables):
    import corpus_pipeline
    from tierfold.llm import common

    docs = spark.read.parquet(f"{odd_tables}/documents.parquet")
    schema, n = docs.schema, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = common.written(stage(spark, docs, odd_tables), name)
        assert [(f.name, f.dataType) for f in docs.schema] == [(f.name, f.dataType) for f in schema]
        assert docs.where("severity <> 's' OR rejected <> 3 OR _row <> doc_id * 2 OR prefix <> 'p'").isEmpty()
        assert n // 2 < docs.count() <= n
        n = docs.count()
    last = corpus_pipeline.STAGES[-1][1](spark, docs, odd_tables)
    assert last.columns == ["doc_id", "ids_packed", "n_tokens", "ids_sha256", "decoded_sha256"] and last.count() == n
    empty = spark.createDataFrame([], schema)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, odd_tables).count() == 0, name
