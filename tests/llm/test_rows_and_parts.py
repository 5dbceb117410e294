"""Rows without ids of their own, test items in several parts, and very long tokens."""

import random

import numpy as np
from pyspark.sql import functions as F

from tierfold.llm import decontam, ngram_join, secrets, toxicity

DOCS = "doc_id long, text string"


def test_shape_sees_the_whole_token():
    plain = "a" * 300
    assert secrets.shape("9" * 300) & 1 << 12
    assert secrets.shape("9" * 300) == secrets.shape("9" * 200)
    assert secrets.shape(plain + "Z7/") != secrets.shape(plain + "aaa")
    assert secrets.shape("Z7/" + plain) & 0xF80 == secrets.shape(plain + "Z7/a") & 0xF80


def test_keep_one_goes_by_row(spark):
    a = "one two three four five six seven eight nine ten eleven twelve"
    near = a + " thirteen"
    b = "red green blue white black brown pink grey gold"
    c = "north south east west up down left right"
    rows = [(1, a), (5, near), (5, b), (7, c), (7, c + " x"), (None, a), (None, "p q r s t u v"), (None, "p q r s t u v"), (8, None), (8, ""), (8, "")]
    docs = spark.createDataFrame(rows, DOCS).withColumn("lang", F.lit("en")).repartition(4)
    kept = ngram_join.keep_one(docs, 5, 80)
    assert kept.columns == docs.columns
    assert sorted(((r["doc_id"], r["text"]) for r in kept.collect()), key=str) == sorted([(1, a), (5, b), (7, c), (None, "p q r s t u v"), (8, None), (8, "")], key=str)


def test_columns_of_any_name_stay_as_they_are(spark):
    text = "one two three four five six seven eight nine ten eleven twelve"
    rows = [(i, f"{text} {i % 2}", "kept", "row", 7) for i in range(6)] + [(3, f"{text} 1", "kept", "another", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, severity string, _row string, rejected int")
    kept = ngram_join.keep_one(docs, 5, 80)
    assert kept.columns == docs.columns and kept.count() == 1 and kept.first()["_row"] == "row"
    clash = spark.createDataFrame([(i, f"word{i % 5} vile" if i % 3 == 0 else f"word{i % 5} fine", "as it was", 1.5) for i in range(300)], "doc_id long, text string, severity string, P_Toxic double")
    labels = clash.selectExpr("doc_id", "1 AS quality", "CAST(doc_id % 3 = 0 AS INT) AS toxic")
    clean = toxicity.keep_clean(clash, labels)
    assert clean.schema == clash.schema and clean.count() == 200
    assert clean.select("severity", "P_Toxic").distinct().collect() == [("as it was", 1.5)]


def test_gradient_of_the_grades_likelihood():
    rng = np.random.default_rng(5)
    score, grades, theta, h = rng.normal(0, 4, 60), rng.integers(0, 3, 60), np.array([-0.7, 1.1]), 1e-5
    log, by_score, by_theta, curves = toxicity.log_likelihood(score, theta, grades)
    p1, p2 = 1 / (1 + np.exp(theta[0] - score)), 1 / (1 + np.exp(theta[1] - score))
    assert np.allclose(log, np.log(np.choose(grades, [1 - p1, p1 - p2, p2])))
    near = lambda s, t: toxicity.log_likelihood(s, t, grades)
    assert np.allclose(by_score, (near(score + h, theta)[0] - near(score - h, theta)[0]) / (2 * h), atol=1e-6)
    for k in range(2):
        step = h * np.eye(2)[k]
        assert np.allclose(by_theta[k], (near(score, theta + step)[0] - near(score, theta - step)[0]) / (2 * h), atol=1e-6)
        assert np.allclose(-curves[k], (near(score, theta + step)[2][k] - near(score, theta - step)[2][k]) / (2 * h), atol=1e-5)
    assert np.allclose(-curves[2], (near(score, theta + h * np.eye(2)[0])[2][1] - near(score, theta - h * np.eye(2)[0])[2][1]) / (2 * h), atol=1e-5)


def test_scores_do_not_depend_on_item_parts(spark, monkeypatch):
    rnd = random.Random(6)
    common = [f"w{i}" for i in range(30)]
    question = lambda i: [rnd.choice([*common, f"term{i}", f"rare{rnd.randrange(400)}"]) for _ in range(30)]
    items = [(i, " ".join(question(i)) + f"? It is answer{i} for term{i % 3}.") for i in range(40)]
    items.append((40, "long " + " ".join(f"l{i}" for i in range(100)) + ". The end."))
    filler = " ".join(rnd.choice(common) for _ in range(40))
    docs = [(i, f"{filler} {t.split(' ', 3)[3]} {filler}") for i, t in items]
    frames = spark.createDataFrame(docs, DOCS), spark.createDataFrame(items, "item_id long, text string")
    whole = sorted(map(tuple, decontam.contaminated(*frames).collect()))
    monkeypatch.setattr(decontam, "MAX_ITEM_BYTES", 700)
    assert decontam.item_parts(frames[1])[0] > 2
    parts = sorted(map(tuple, decontam.contaminated(*frames).collect()))
    assert [(*r[:2], *(round(x, 9) for x in r[2:])) for r in parts] == [(*r[:2], *(round(x, 9) for x in r[2:])) for r in whole]
    assert any(r[2] < 0.999 for r in whole)
    dropped = {r["doc_id"] for r in decontam.drop_contaminated(frames[0].withColumn("score", F.lit("x")), frames[1]).collect()}
    assert dropped == {d for d, _ in docs} - {r[0] for r in whole}
