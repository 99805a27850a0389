"""Jaccard join of documents on word shingles: a MinHash LSH forest, then exact verification.

1. Every document's set of five-word shingles (64-bit hashes; a text of one to four words is one shingle) gets a
   signature of 128 minima. Documents with equal sets fall into one row, by a 128-bit key of the set.
2. A forest of 16 trees holds each signature under 16 prefixes of 8 minima. A tree is a sorted table, dealt by the
   shortest prefix that is ever used. Matching starts with whole prefixes and shortens them one value at a time until
   the chance to meet at the threshold, 1 - (1 - t^depth)^trees, reaches the target recall.
3. Inside a run of equal prefixes, signatures elect leaders instead of forming all pairs: a leader is compared with
   everything left in the run, what is likely near it is linked to it, and what is very near it leaves, as the leader
   then stands for it at every shorter prefix (distances obey the triangle inequality). A run thus gives at most one
   edge less than it has members. A shard in which a frequent prefix lies is cut by a salt; each part elects leaders by
   itself, and the leaders that are left of all parts meet in a second election.
4. Linked sets meet, component by component, and all their pairs are counted exactly. A component too large for a task
   is cut into tiles of two blocks each, so no pair is left out and none is emitted: a tile returns each member's number
   of links and a spanning tree.

Nulls: a null text is empty; documents without words form one class without links. Null doc_ids count as the largest.
Rows repeated whole belong to one class. Very long texts only have larger sets. Empty tables give empty results.
Columns other than doc_id and text are not read; `one_of_each` returns the caller's columns, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import boxed, bytes_of, materialize, mix, partitions_for, pieces, span_hash, spread_join, text_of, unboxed, word_spans
from .components import connected

WIDTH, TREES, DEPTH = 5, 16, 8
#: Jaccard similarity from which documents are near, as a fraction.
NEAR = (4, 5)
RECALL = 0.999
#: Estimated similarities (over 64 one-byte minima) from which a pair is linked, and from which a member leaves its run.
LINK, CLOSE = 0.35, 0.88
_RNG = np.random.Generator(np.random.PCG64(20240229))
SEEDS = _RNG.integers(1, 1 << 63, TREES * DEPTH, np.uint64) * np.uint64(2) + np.uint64(1)
_ORDER = _RNG.integers(1, 1 << 63, WIDTH, np.uint64) * np.uint64(2) + np.uint64(1)


def stop_depth(recall: float = RECALL, similarity: float = NEAR[0] / NEAR[1]) -> int:
    """The longest prefix that reaches the target recall."""
    return next(d for d in range(DEPTH, 0, -1) if d == 1 or 1 - (1 - similarity**d) ** TREES >= recall)


def shingle_sets(buf: np.ndarray, off: np.ndarray, width: int = WIDTH) -> list[np.ndarray]:
    """Each text's sorted distinct shingle hashes."""
    start, end, upto = word_spans(buf, off)
    words = span_hash(buf, start, end)
    n = max(0, len(words) - width + 1)
    rolled = np.zeros(n, np.uint64)
    for k in range(width):
        rolled += words[k : k + n] * _ORDER[k]
    rolled = mix(rolled)
    out = []
    for a, b in zip(upto[:-1].tolist(), upto[1:].tolist()):
        if b - a >= width:
            out.append(np.unique(rolled[a : b - width + 1]))
        elif b > a:
            out.append(mix((words[a:b] * _ORDER[: b - a]).sum(keepdims=True) + np.uint64(b - a)))
        else:
            out.append(words[:0])
    return out


def set_key(s: np.ndarray) -> bytes:
    return np.array([mix(s).sum(), (mix(s ^ np.uint64(0xA5A5A5A5A5A5A5A5)) * SEEDS[0]).sum() + np.uint64(len(s))], np.uint64).tobytes()


def signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i, j in pieces(batch.column(1)):
            sets = shingle_sets(*bytes_of(batch.column(1).slice(i, j - i)))
            size = np.array([len(s) for s in sets], np.int64)
            full = np.flatnonzero(size)
            low = np.zeros((len(sets), len(SEEDS)), np.uint32)
            if len(full):
                flat = np.concatenate([sets[k] for k in full])
                first = np.cumsum(size[full]) - size[full]
                for k, seed in enumerate(SEEDS):
                    low[full, k] = np.minimum.reduceat(((flat * seed) >> np.uint64(32)).astype(np.uint32), first)
            small = low[:, ::2].astype(np.uint8)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).slice(i, j - i), batch.column(2).slice(i, j - i), pa.array([set_key(s) for s in sets], pa.binary()), pa.array(size),
                    pa.array([r.tobytes() for r in low.astype(">u4")], pa.binary()), pa.array([r.tobytes() for r in small], pa.binary()),
                ],
                ["doc_id", "text_hash", "set_key", "n_shingles", "minima", "small"],
            )


class Linker:
    """Spanning edges of what is found linked."""

    def __init__(self, n: int):
        self.label, self.edges = np.arange(n), []

    def link(self, leader: int, others: np.ndarray) -> None:
        labels, at = np.unique(self.label[others], return_index=True)
        new = labels != self.label[leader]
        if new.any():
            self.edges += [(leader, int(others[k])) for k in at[new]]
            self.label[np.isin(self.label, labels[new])] = self.label[leader]


def forest_edges(keys: list[bytes], prefix: np.ndarray, small: np.ndarray, stop: int) -> tuple[list[tuple[int, int]], np.ndarray]:
    """prefix: minima of one tree for each set (n x DEPTH); small: the short signatures. Edges between sets that may be near, and the sets for which no other stands."""
    order = np.lexsort(prefix.T[::-1])
    found = Linker(len(keys))
    live = order
    for depth in range(DEPTH, stop - 1, -1):
        if len(live) < 2:
            break
        head = prefix[live, :depth]
        begins = np.flatnonzero(np.concatenate([[True], (head[1:] != head[:-1]).any(axis=1)]))
        sizes = np.diff(np.append(begins, len(live)))
        out = np.zeros(len(live), bool)
        two = begins[sizes == 2]
        alike = (small[live[two]] == small[live[two + 1]]).mean(axis=1)
        for k in np.flatnonzero(alike >= LINK):
            found.link(int(live[two[k]]), live[two[k] + 1 : two[k] + 2])
        out[two[alike >= CLOSE] + 1] = True
        for b, n in zip(begins[sizes > 2].tolist(), sizes[sizes > 2].tolist()):
            left = np.arange(b, b + n)
            while len(left) > 1:
                leader, left = left[0], left[1:]
                alike = (small[live[left]] == small[live[leader]]).mean(axis=1)
                if (near := live[left[alike >= LINK]]).size:
                    found.link(int(live[leader]), near)
                out[left[alike >= CLOSE]] = True
                left = left[alike < CLOSE]
        live = live[~out]
    return found.edges, live


FOREST = "u binary, v binary, shard int, set_key binary, prefix binary, small binary"


def _forest(stop: int):
    """Edges, and with a `salts` above 1 the leaders that are left, as rows for the second election."""

    def run(table: pa.Table) -> pa.Table:
        keys = table.column("set_key").to_pylist()
        n = len(keys)
        prefix = np.frombuffer(b"".join(table.column("prefix").to_pylist()), ">u4").reshape(n, DEPTH).astype(np.uint32)
        small = np.frombuffer(b"".join(table.column("small").to_pylist()), np.uint8).reshape(n, -1)
        edges, live = forest_edges(keys, prefix, small, stop)
        left = table.take(pa.array(np.sort(live) if table.column("salts")[0].as_py() > 1 else live[:0]))
        none = lambda k, kind: pa.nulls(k, kind)
        cols = {"u": pa.array([keys[a] for a, _ in edges] + [None] * len(left), pa.binary()), "v": pa.array([keys[b] for _, b in edges] + [None] * len(left), pa.binary())}
        for name, kind in (("shard", pa.int32()), ("set_key", pa.binary()), ("prefix", pa.binary()), ("small", pa.binary())):
            cols[name] = pa.chunked_array([none(len(edges), kind), *left.column(name).cast(kind).chunks])
        return pa.table(cols)

    return run


#: Rows of a shard from which it is cut into parts of about as many.
SHARD_ROWS = 50_000


def _elected(trees: DataFrame, stop: int) -> DataFrame:
    """trees: (shard, set_key, prefix, small). Edges (u, v) of all shards."""
    per = trees.groupBy("shard").agg(F.count("*").alias("k"))
    # those above a thousandth of all rows or SHARD_ROWS: fewer than a thousand, at any size
    total = F.sum("k").over(Window.partitionBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    limit = F.greatest(F.lit(SHARD_ROWS), (total / 1000).cast("long"))
    hot = materialize(per.withColumn("limit", limit).filter("k > limit").select("shard", F.ceil(F.col("k") / SHARD_ROWS).cast("int").alias("salts")))
    if hot.isEmpty():
        return trees.withColumn("salts", F.lit(1)).groupBy("shard").applyInArrow(_forest(stop), FOREST).select("u", "v")
    x = trees.join(F.broadcast(hot), "shard", "left").withColumn("salts", F.coalesce("salts", F.lit(1)))
    first = materialize(x.withColumn("salt", F.pmod(F.xxhash64("set_key"), F.col("salts"))).groupBy("shard", "salt").applyInArrow(_forest(stop), FOREST))
    second = first.filter("set_key IS NOT NULL").withColumn("salts", F.lit(1)).groupBy("shard").applyInArrow(_forest(stop), FOREST)
    return first.filter("u IS NOT NULL").select("u", "v").unionByName(second.select("u", "v"))


def _overlaps(rows: list[np.ndarray], cols: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections, by products of 0/1 matrices over slices of the common elements."""
    size = lambda sets: np.array([len(s) for s in sets])
    both = np.intersect1d(np.unique(np.concatenate(rows)), np.unique(np.concatenate(cols)), assume_unique=True)
    coded = []
    for sets in (rows, cols):
        owner, flat = np.repeat(np.arange(len(sets)), size(sets)), np.concatenate(sets)
        at = np.searchsorted(both, flat)
        ok = (at < len(both)) & (both[np.minimum(at, len(both) - 1)] == flat) if len(both) else np.zeros(len(flat), bool)
        order = np.argsort(at[ok], kind="stable")
        coded.append((at[ok][order], owner[ok][order], len(sets)))
    out, step = np.zeros((len(rows), len(cols)), np.float32), 2048
    for lo in range(0, len(both), step):
        dense = []
        for at, owner, n in coded:
            a, b = np.searchsorted(at, [lo, lo + step])
            m = np.zeros((n, step), np.float32)
            m[owner[a:b], at[a:b] - lo] = 1
            dense.append(m)
        out += dense[0] @ dense[1].T
    return out


def exact_links(left: list[np.ndarray], right: list[np.ndarray] | None, near: tuple[int, int] = NEAR):
    """Links of each set in left (and right), and a spanning tree over positions (right's follow left's). right None: pairs inside left."""
    a = np.array([len(s) for s in left])
    other = left if right is None else right
    b = np.array([len(s) for s in other])
    n = len(left)
    found = Linker(n + (0 if right is None else len(other)))
    links = np.zeros(len(found.label), np.int64)
    shift = 0 if right is None else n
    for lo in range(0, n, 512):
        part = left[lo : lo + 512]
        inter = _overlaps(part, other).astype(np.int64)
        union = a[lo : lo + 512, None] + b[None, :] - inter
        hit = (inter * near[1] >= near[0] * union) & (inter > 0)
        if right is None:
            hit[np.arange(len(part)), lo + np.arange(len(part))] = False
        links[lo : lo + len(part)] += hit.sum(axis=1)
        if right is not None:
            links[n:] += hit.sum(axis=0)
        for i in np.flatnonzero(hit.any(axis=1)):
            found.link(lo + int(i), np.flatnonzero(hit[i]) + shift)
    return links, found


def _verify(near: tuple[int, int]):
    def run(table: pa.Table) -> pa.Table:
        comp, key, side, cross = (table.column(c).to_pylist() for c in ("comp", "set_key", "side", "cross"))
        sets = [np.frombuffer(x, np.uint64) for x in table.column("shingles").to_pylist()]
        groups: dict[bytes, dict[bytes, int]] = {}
        for i, (c, k) in enumerate(zip(comp, key)):
            groups.setdefault(c, {}).setdefault(k, i)
        out: dict[str, list] = {"u": [], "v": [], "links": []}
        for members in groups.values():
            own = sorted(members.values(), key=lambda i: key[i])
            left, right = [i for i in own if side[i] == 0], [i for i in own if side[i] == 1]
            # a block may have got no set: the pairs inside the other block are those of its own tile
            if len(own) < 2 or not left or (cross[own[0]] and not right):
                continue
            links, found = exact_links([sets[i] for i in left], [sets[i] for i in right] if cross[own[0]] else None, near)
            every = left + right
            root: dict[int, int] = {}
            for p, i in enumerate(every):
                if links[p]:
                    r = root.setdefault(int(found.label[p]), i)
                    for name, v in zip(out, (key[i], key[r], int(links[p]))):
                        out[name].append(v)
        return pa.table({"u": pa.array(out["u"], pa.binary()), "v": pa.array(out["v"], pa.binary()), "links": pa.array(out["links"], pa.int64())})

    return run


def _shingles(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text"))
            for i, j in pieces(texts):
                sets = shingle_sets(*bytes_of(texts.slice(i, j - i)), width)
                cols = {n: batch.column(k).slice(i, j - i) for k, n in enumerate(batch.schema.names) if n != "text"}
                cols["shingles"] = pa.array([s.tobytes() for s in sets], pa.binary())
                yield pa.RecordBatch.from_pydict(cols)

    return run


#: A task verifies two blocks of at most about so many sets and shingles.
BLOCK_SETS, BLOCK_SHINGLES = 4096, 3_000_000


def near_classes(docs: DataFrame, near: tuple[int, int] = NEAR, recall: float = RECALL) -> tuple[DataFrame, DataFrame]:
    """(members, classes). members: one row for each row of docs (doc_id, text_hash, set_key). classes: (set_key, root, links) for each set that is near another."""
    rows = docs.select("doc_id", text_of().alias("text"), F.xxhash64(text_of()).alias("text_hash"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    signed = materialize(rows.mapInArrow(signatures, f"doc_id {kind}, text_hash long, set_key binary, n_shingles long, minima binary, small binary"))
    members = signed.select("doc_id", "text_hash", "set_key")
    full = signed.filter("n_shingles > 0")
    sets = full.groupBy("set_key").agg(F.first("minima").alias("minima"), F.first("small").alias("small"))
    stop = stop_depth(recall, near[0] / near[1])
    shards = partitions_for(signed, 2 << 20, least=1)
    trees = sets.select("set_key", "small", "minima", F.explode(F.sequence(F.lit(0), F.lit(TREES - 1))).alias("tree"))
    trees = trees.select("set_key", "small", "tree", F.expr(f"substring(minima, tree * {4 * DEPTH} + 1, {4 * DEPTH})").alias("prefix"))
    trees = trees.withColumn("shard", F.col("tree") * shards + F.pmod(F.xxhash64(F.expr(f"substring(prefix, 1, {4 * stop})")), F.lit(shards)).cast("int"))
    comps = connected(_elected(trees.select("shard", "set_key", "prefix", "small"), stop))
    reps = full.groupBy("set_key").agg(F.min(F.struct("doc_id", "text_hash")).alias("rep"), F.max("n_shingles").alias("n"))
    parts = materialize(comps.join(reps, comps.node == reps.set_key).select("set_key", F.col("rep.doc_id").alias("r_id"), F.col("rep.text_hash").alias("r_hash"), "n", F.col("root").alias("comp")))
    load = parts.groupBy(F.col("comp").alias("c")).agg(F.count("*").alias("c_sets"), F.sum("n").alias("c_shingles"))
    load = load.select("c", F.greatest(F.ceil(F.col("c_sets") / BLOCK_SETS), F.ceil(F.col("c_shingles") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    total = parts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    bundles = max(8, -(-total // BLOCK_SHINGLES) * 2)
    dealt = parts.join(load, parts.comp == load.c).drop("c", "n")
    block = F.pmod(F.xxhash64("set_key"), F.col("blocks")).cast("int")
    # a block meets itself and each other block once; the lower number is the left side
    dealt = dealt.withColumn("block", block).withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    low, high = F.least("block", "with"), F.greatest("block", "with")
    dealt = dealt.withColumn("side", F.when(F.col("block") > F.col("with"), 1).otherwise(0)).withColumn("cross", F.col("block") != F.col("with"))
    dealt = dealt.withColumn("tile", F.when(F.col("blocks") == 1, F.pmod(F.xxhash64("comp"), F.lit(bundles)).cast("string")).otherwise(F.concat_ws(":", F.hex("comp"), low, high)))
    # one text for each set; the plan is the same at every size, since what is joined grows with the input
    texts = rows.join(dealt.select("tile", "comp", "side", "cross", "set_key", "r_id", "r_hash").hint("merge"), F.col("doc_id").eqNullSafe(F.col("r_id")) & (F.col("text_hash") == F.col("r_hash")))
    bags = texts.select("tile", "comp", "side", "cross", "set_key", "text").mapInArrow(_shingles(WIDTH), "tile string, comp binary, side int, cross boolean, set_key binary, shingles binary")
    found = materialize(bags.groupBy("tile").applyInArrow(_verify(near), "u binary, v binary, links long"))
    links = found.groupBy(F.col("u").alias("set_key")).agg(F.sum("links").alias("links"))
    roots = connected(found.select("u", "v"))
    classes = materialize(links.join(roots, links.set_key == roots.node).select("set_key", "root", "links"))
    return members, classes


def near_join(docs: DataFrame, **how) -> DataFrame:
    """One row for each row of docs: doc_id, class_id (least doc_id of its class), links (different sets near its own), class_size, class_key, set_key and text_hash.

    A set's rows are added up first, then a class's sets; the numbers go back the same way by `spread_join`, so neither a
    set of very many copies nor a class of very many sets is one task's.
    """
    members, classes = near_classes(docs, **how)
    per_set = members.groupBy("set_key").agg(F.min("doc_id").alias("least"), F.count("*").alias("s_rows"))
    linked = classes.select(F.col("set_key").alias("c_key"), "root", "links")
    sets = per_set.join(linked, F.col("set_key") == F.col("c_key"), "left")
    sets = materialize(sets.select("set_key", "least", "s_rows", F.coalesce("root", "set_key").alias("class_key"), F.coalesce("links", F.lit(0)).cast("long").alias("links")))
    n_sets, n_rows = sets.agg(F.count("*"), F.coalesce(F.sum("s_rows"), F.lit(0))).first()
    whole = sets.groupBy("class_key").agg(F.min("least").alias("class_id"), F.sum("s_rows").alias("class_size"), F.count("*").alias("k"))
    numbers = spread_join(sets.drop("least"), whole, "class_key", "k", n_sets)
    return spread_join(members, numbers, "set_key", "s_rows", n_rows).select("doc_id", "class_id", "links", "class_size", "class_key", "set_key", "text_hash")


def one_of_each(docs: DataFrame, **how) -> DataFrame:
    """docs without the near copies: of each class the row with the least doc_id (nulls last) stays, as it is."""
    x = materialize(near_join(docs.select("doc_id", "text"), **how))
    here = F.struct(F.col("doc_id").isNull(), F.col("doc_id"), F.col("text_hash"))
    best = x.groupBy("class_key").agg(F.min(here).alias("best"), F.count("*").alias("k"))
    x = spread_join(x, best, "class_key", "k", x.count()).select(F.col("doc_id").alias("g_id"), F.col("text_hash").alias("g_hash"), (here == F.col("best")).alias("stays"))
    x = materialize(x.groupBy("g_id", "g_hash", "stays").agg(F.count("*").alias("g_n")))
    own = boxed(docs, "doc_id", "text").select("own", "doc_id", F.xxhash64(text_of()).alias("o_hash"))
    same = F.col("doc_id").eqNullSafe(F.col("g_id")) & (F.col("o_hash") == F.col("g_hash"))
    repeated = x.filter("stays AND g_n > 1")
    if repeated.isEmpty():
        return unboxed(own.join(x.filter("NOT stays").hint("merge"), same, "left_anti"), docs.columns)
    # of rows repeated whole one stays
    once = own.join(repeated, same).dropDuplicates(["g_id", "g_hash"]).select("own")
    return unboxed(own.join(x.filter("NOT stays OR g_n > 1").hint("merge"), same, "left_anti").select("own").unionByName(once), docs.columns)
