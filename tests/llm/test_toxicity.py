import random
import zlib

import numpy as np
import pyarrow as pa

from blockspectrum.llm import toxicity


def corpus(n=1500):
    rnd = random.Random(2)
    rows, labels = [], []
    for i in range(n):
        bad = rnd.random() < 0.15
        words = [rnd.choice("abcdefgh") * rnd.randint(1, 6) for _ in range(60)]
        if bad:
            for _ in range(4):
                words[rnd.randrange(60)] = rnd.choice(["Vile,", "nasty", "foul!"])
        rows.append((i, " ".join(words)))
        if rnd.random() < 0.5:
            labels.append((i, 1, int(bad)))
    return rows, labels


def test_held_out_accuracy(spark):
    rows, labels = corpus()
    docs, lab = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = toxicity.train(docs, lab)
    got = {r.doc_id: r.score for r in toxicity.score(docs, model).collect()}
    held = [(got[i], t) for i, _, t in labels if zlib.crc32(str(i).encode()) % 3 == 1]
    pos, neg = [s for s, t in held if t], [s for s, t in held if not t]
    assert np.mean([[p > n for n in neg] for p in pos]) > 0.97
    assert all(0 <= s <= 1 for s in got.values())
    # labels of the held-out fold don't matter
    flipped = spark.createDataFrame([(i, q, 1 - t if zlib.crc32(str(i).encode()) % 3 == 1 else t) for i, q, t in labels], lab.schema)
    again = {r.doc_id: r.score for r in toxicity.score(docs.repartition(3), toxicity.train(docs.repartition(7), flipped)).collect()}
    assert again == got


def test_odd_rows_and_no_positives(spark):
    docs = spark.createDataFrame([(None, None), (1, ""), (2, "x " * 50_000), (2, "x " * 50_000)], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    scores = [r.score for r in toxicity.score(docs, toxicity.train(docs, none)).collect()]
    assert len(scores) == 4 and len({round(s, 12) for s in scores}) == 1
    empty = docs.limit(0)
    assert toxicity.score(empty, toxicity.train(empty, none)).count() == 0


def test_features_are_sets_of_words_and_beginnings():
    flat, at = toxicity.features(pa.array(["Stupid stupid", None, "stupidity", "stupid"]))
    sets = [set(flat[a:b]) for a, b in zip(at[:-1], at[1:])]
    assert sets[0] == sets[3] and not sets[1] and len(sets[0]) == 2  # the word and its first five bytes
    assert len(sets[0] & sets[2]) >= 1


def test_held_out_accuracy_on_a_given_table(spark):
    from pyspark.sql import functions as F

    at = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{at}/documents.parquet"), spark.read.parquet(f"{at}/labels.parquet")
    scores = toxicity.score(docs, toxicity.train(docs, labels))
    got = scores.join(labels.groupBy("doc_id").agg(F.max("toxic").alias("toxic")), "doc_id").filter((toxicity.remainder(F.col("doc_id")) == 1) & F.col("toxic").isNotNull()).select("score", "toxic").toPandas()
    pos, neg = got.score[got.toxic == 1].to_numpy(), got.score[got.toxic == 0].to_numpy()
    auc = np.mean([(p > neg).mean() + (p == neg).mean() / 2 for p in pos])
    hits = (got.score >= 0.7) & (got.toxic == 1)
    precision, recall = hits.sum() / max(1, (got.score >= 0.7).sum()), hits.sum() / len(pos)
    print("auc", auc, "precision", precision, "recall", recall)
    assert auc > 0.93 and precision > 0.75 and recall > 0.75


def test_thinned_bags_are_bounded_and_alike():
    bag = np.arange(0, 30_000, 3, dtype=np.int32)
    thin = toxicity.thinned(bag, 100)
    assert len(thin) == 100 and (np.diff(thin) > 0).all() and set(thin) <= set(bag) and (toxicity.thinned(bag[::-1].copy(), 100) == thin).all()
    assert toxicity.thinned(bag[:50], 100) is not None and len(toxicity.thinned(bag[:50], 100)) == 50
