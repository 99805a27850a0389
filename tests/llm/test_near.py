import itertools
import random
import re

import numpy as np
import pytest

from blockspectrum.llm import near
from blockspectrum.llm.components import connected

WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def bag(text):
    w = WORDS.findall(text or "")
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def brute(rows):
    """doc position -> (class id, links to other sets)."""
    sets = [bag(t) for _, t in rows]
    distinct = sorted(set(sets), key=sorted)
    at = {s: i for i, s in enumerate(distinct)}
    root, links = list(range(len(distinct))), [0] * len(distinct)

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in itertools.combinations(range(len(distinct)), 2):
        a, b = distinct[i], distinct[j]
        if a and b and len(a & b) * 5 >= 4 * len(a | b):
            links[i] += 1
            links[j] += 1
            root[find(i)] = find(j)
    ids = {}
    for (d, _), s in zip(rows, sets):
        r = find(at[s])
        ids[r] = min(ids.get(r, 1 << 60), d if d is not None else 1 << 60)
    return sorted((d if d is not None else -1, ids[find(at[s])], links[at[s]]) for (d, _), s in zip(rows, sets))


def corpus():
    rnd = random.Random(5)
    word = lambda: "".join(rnd.choice("abcdefgh") for _ in range(5))
    rows = []
    for _ in range(25):
        base = [word() for _ in range(rnd.choice([6, 40, 150, 400]))]
        rows.append(" ".join(base))
        for _ in range(rnd.choice([0, 1, 3, 12])):
            other = list(base)
            for _ in range(rnd.randint(0, max(1, len(base) // 40))):
                other[rnd.randrange(len(other))] = word()
            rows.append(rnd.choice([" ", "\n", "  "]).join(other))
    rows += ["", None, " \n", "one", "one", "one two three", "a b c d", "a b c d e", rows[0], rows[0], "x " * 3000]
    rnd.shuffle(rows)
    return list(enumerate(rows)) + [(3, rows[3]), (4, "another text under the same id as before it")]


def test_against_all_pairs(spark):
    rows = corpus()
    docs = spark.createDataFrame([(d, t, 1, "k") for d, t in rows], "doc_id long, text string, links int, set_key string")
    got = sorted((r.doc_id, r.class_id, r.links) for r in near.near_join(docs).collect())
    assert got == brute(rows)


def test_tiles_lose_no_link(spark, monkeypatch):
    monkeypatch.setattr(near, "BLOCK_SETS", 4)
    rows = corpus()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted((r.doc_id, r.class_id, r.links) for r in near.near_join(docs).collect()) == brute(rows)


def test_empty_blocks_count_no_link_twice(spark, monkeypatch):
    monkeypatch.setattr(near, "BLOCK_SHINGLES", 300)  # more blocks than a component has sets
    rows = corpus()
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted((r.doc_id, r.class_id, r.links) for r in near.near_join(docs).collect()) == brute(rows)


def test_one_of_each_class_stays(spark):
    rows = corpus()
    docs = spark.createDataFrame([(t, d, "s") for d, t in rows] + [("only null id", None, "s")] * 2, "text string, doc_id long, source string")
    kept = near.one_of_each(docs)
    assert kept.columns == docs.columns
    classes = near.near_join(docs).select("class_key").distinct().count()
    got = [(r.doc_id, r.text) for r in kept.collect()]
    assert len(got) == classes and all(near_pairs == 0 for _, _, near_pairs in brute(got))


def test_empty_and_all_null(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert near.near_join(empty).count() == 0 and near.one_of_each(empty).count() == 0
    nulls = spark.createDataFrame([(None, None), (None, None), (1, None)], "doc_id long, text string")
    assert {r.class_id for r in near.near_join(nulls).collect()} == {1}
    assert near.one_of_each(nulls).count() == 1


def test_recall_decides_the_depth():
    assert near.stop_depth(0.9) > near.stop_depth(0.999) == 4
    assert 1 - (1 - 0.8**4) ** 16 >= 0.999 > 1 - (1 - 0.8**5) ** 16


def test_components(spark):
    rnd = np.random.default_rng(3)
    edges = [(int(a), int(b)) for a, b in rnd.integers(0, 300, (180, 2))] + [(i, i + 1) for i in range(1000, 1100)]
    got = {r.node: r.root for r in connected(spark.createDataFrame(edges, "u long, v long")).collect()}
    root = {}
    for a, b in edges:
        if a != b:
            for x in (a, b):
                root.setdefault(x, x)
    for _ in range(400):
        for a, b in edges:
            if a != b:
                root[a] = root[b] = min(root[a], root[b])
    assert got == root


def test_components_do_not_end_unsettled_in_silence(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(100)], "u long, v long")
    with pytest.raises(RuntimeError, match="3 rounds"):
        connected(chain, most_rounds=3)


def test_hubs_and_hot_keys_give_the_same(spark, monkeypatch):
    from blockspectrum.llm import common, components

    rnd = random.Random(5)
    pairs = [(0, i) for i in range(1, 60)] + [(rnd.randrange(100, 160), rnd.randrange(100, 160)) for _ in range(40)] + [(i, i + 1) for i in range(200, 230)]
    edges = spark.createDataFrame(pairs, "u long, v long")
    order = lambda d: sorted(map(tuple, d.collect()))
    assert order(components.connected(edges, hot_rows=3)) == order(components.connected(edges))
    rows = spark.createDataFrame([(i % 7 if i % 2 else 3, i) for i in range(200)], "key long, n long")
    per = rows.groupBy("key").count().withColumnRenamed("count", "c").selectExpr("key", "c", "key * 10 AS ten")
    want = order(rows.join(per.drop("c"), "key"))
    assert order(common.spread_join(rows, per, "key", "c", 200, least=5)) == want == order(common.spread_join(rows, per, "key", "c", 200))


def test_cut_shards_find_the_same_classes(spark, monkeypatch):
    rnd = random.Random(6)
    word = lambda: "".join(rnd.choice("abcdefghij") for _ in range(5))
    base = [word() for _ in range(300)]
    rows = []
    for i in range(120):  # one large class of near copies, and texts of their own
        w = list(base)
        w[rnd.randrange(300)] = word()
        rows.append((i, " ".join(w)))
    rows += [(200 + i, " ".join(word() for _ in range(80))) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = sorted(map(tuple, near.near_join(docs).select("doc_id", "class_id", "links", "class_size").collect()))
    monkeypatch.setattr(near, "SHARD_ROWS", 20)
    got = sorted(map(tuple, near.near_join(docs).select("doc_id", "class_id", "links", "class_size").collect()))
    assert got == want and max(r[3] for r in got) == 120


def test_recall_of_queries_against_all_rows(spark):
    """Ids divisible by 50 against all rows of sf0.1: the share of near texts (exact similarity of 0.8) that share the query's class."""
    import re
    from collections import Counter, defaultdict

    path = "/root/testdata/sf0.1/documents.parquet"
    rows = {r.doc_id: r.text or "" for r in spark.read.parquet(path).select("doc_id", "text").collect()}
    bags, holds = {}, defaultdict(list)
    for d, t in rows.items():
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        bags[d] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    queries = [d for d in rows if d % 50 == 0]
    wanted = set().union(*[bags[d] for d in queries])
    for d, b in bags.items():
        for s in b & wanted:
            holds[s].append(d)
    klass = {r.doc_id: r.class_id for r in near.near_join(spark.read.parquet(path)).select("doc_id", "class_id").collect()}
    pairs = found = 0
    for q in queries:
        shared = Counter(d for s in bags[q] for d in holds[s])
        for d, n in shared.items():
            if d != q and 5 * n >= 4 * (len(bags[q]) + len(bags[d]) - n):
                pairs, found = pairs + 1, found + (klass[d] == klass[q])
    print("pairs", pairs, "found", found)
    assert pairs > 20 and found >= 0.99 * pairs
