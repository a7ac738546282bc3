import zlib

import numpy as np

from crowdgraph.llm import toxicity


def corpus():
    rng = np.random.default_rng(2)
    plain, bad = [f"word{i}" for i in range(300)], ["zorg", "blarg", "snek", "murk", "vequil"]
    rows, labels = [], []
    for i in range(1500):
        toxic = i % 7 == 0
        words = list(rng.choice(plain, 60)) + (list(rng.choice(bad, 3)) if toxic else [])
        rng.shuffle(words)
        rows.append((i, " ".join(words), "en", "s", 0.5))
        if i % 2 == 0:
            labels.append((i, 1, int(toxic)))
    return rows, labels


def test_held_out_accuracy_and_odd_rows(spark):
    rows, labels = corpus()
    extra = [(None, rows[0][1], None, None, None), (2000, None, "en", "s", 0.0), (2001, "", "en", "s", 0.0), (7, rows[7][1], "en", "s", 0.0)]
    df = spark.createDataFrame(rows + extra, "doc_id bigint, text string, lang string, source string, score double")
    lab = spark.createDataFrame(labels + [(None, 1, 1), (4, 1, None)], "doc_id bigint, quality int, toxic int")
    got = toxicity.score(df, lab).collect()
    assert len(got) == len(rows) + len(extra)
    assert all(r.held_out == (r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == int(r.score >= 0.5) for r in got)
    test = [r for r in got if r.held_out and r.doc_id < 1500]
    assert np.mean([r.predicted == (r.doc_id % 7 == 0) for r in test]) > 0.97
    by = {r.doc_id: r for r in got}
    assert by[2000].predicted == by[2001].predicted == 0 and by[None].score == by[0].score
    flipped = lab.withColumn("toxic", toxicity.F.when(toxicity.held_out(toxicity.F.col("doc_id")), 1 - toxicity.F.col("toxic")).otherwise(toxicity.F.col("toxic")))
    assert {r.doc_id: r.score for r in toxicity.score(df, flipped).collect()} == {r.doc_id: r.score for r in got}
    kept = toxicity.keep_clean(df, lab)
    assert kept.columns == df.columns and kept.count() == sum(1 - r.predicted for r in got)
    assert toxicity.score(df.where("false"), lab).count() == 0
    assert toxicity.score(df.limit(5), lab.where("false")).where("predicted = 1").count() == 0


def test_correction_keeps_the_negative_risk_from_running_away():
    rng = np.random.default_rng(0)
    pos = [np.array([1, 2], np.uint32)] * 50
    unl = [np.array([1, 2], np.uint32)] * 20 + [rng.integers(10, 400, 8).astype(np.uint32) for _ in range(180)]
    w, b = toxicity.fit(pos, unl, 0.1, toxicity.Settings(batch=64))
    assert w[[1, 2]].sum() + b > 0 > b


def test_the_sample_is_bounded_by_rows(spark):
    s = toxicity.Settings(positives=40, unlabelled=90)
    rows = [(7, f"zorg {i % 50} word", "en") for i in range(3000)] + [(i, f"plain words {i}", "en") for i in range(1000, 1200)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string").repartition(7)
    lab = spark.createDataFrame([(7, 1)] * 300 + [(i, 0) for i in range(1000, 1200)], "doc_id bigint, toxic int")
    assert zlib.crc32(b"7") % 5
    pos, unl, _ = toxicity.sample(df, lab, s)
    assert len(pos) == 40 and len(unl) == 90 and len({x.tobytes() for x in pos}) == 40
