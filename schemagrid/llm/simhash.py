"""SimHash near-duplicates with the generalised pigeonhole principle.

Fingerprints: XXH64 (seed 42) of each 3-word shingle of the whole text; a bit is 1 if more than
half of the shingles have it. Equal fingerprints are one node. Two nodes link at ``tau`` (3) or
fewer differing bits; a component's id is the least document id in it.

Candidates: the 64 bits are dealt into m parts, correlated bits into the same part, and each part
gets its own threshold t_i >= -1 with sum(t_i) = tau - m + 1. If every part i differed in more
than t_i bits, the whole would differ in at least sum(t_i + 1) = tau + 1 bits; so two linked nodes agree
up to t_i bits in some part i with t_i >= 0. m and the thresholds are chosen by dynamic
programming over estimated costs: keys written, and pairs met (from pair distances in a sample of
at most ``SAMPLE`` nodes; the sample sets the plan only, every node is keyed and verified).

A node is keyed, for each part with t_i >= 0, by the part's value and all values up to t_i bits
away. Keys that more than ``most`` nodes share are refined: the free bits are dealt into tau + 1
sub-parts, of which one must be equal, and so on until keys are small or ``FREE`` or fewer bits are free, so
that no key can have more than 2**FREE nodes. Within a key, a search from each unvisited
node finds the links to nodes not yet reached: one link for each node found, never all pairs.

Defined results: a null or empty text has fingerprint 0 and links like any other; repeated rows
repeat; a row without id takes part in linking and gets its component's least id, null if the component has none; an
empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import Texts

TAU, SHINGLE, SEED, SAMPLE, MOST, FREE, BITS = 3, 3, 42, 4096, 20_000, 18, 64


def fingerprint(text: bytes, n: int = SHINGLE, seed: int = SEED) -> int:
    import xxhash

    words = text.lower().split()  # bytes: A-Z only, and the six ASCII white spaces
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) <= n:
        return digest(b" ".join(words), seed)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    view = memoryview(joined)
    total, count = np.zeros(BITS, np.int64), len(words) - n + 1
    for k in range(0, count, 1 << 16):
        part = slice(k, min(k + (1 << 16), count))
        h = np.fromiter((digest(view[a:b], seed) for a, b in zip(starts[part].tolist(), ends[n - 1 :][part].tolist())), np.uint64, part.stop - part.start)
        total += bit_counts(h)
    bits = np.flatnonzero(2 * total > count)
    return int(sum(1 << int(b) for b in bits))


def bit_counts(h: np.ndarray) -> np.ndarray:
    """How many of the values have each bit, the lowest bit first."""
    bits = np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    total = np.zeros(BITS, np.int64)
    for k in range(0, len(bits), 255):  # byte sums stay within a byte
        total += np.add.reduce(bits[k : k + 255], axis=0, dtype=np.uint8)
    return total


def fingerprints(docs: DataFrame, *, id_cols: tuple[str, ...] = ("doc_id",), text_col: str = "text") -> DataFrame:
    """id_cols and fp, the 64 bits as a signed long."""

    def make():
        def function(rows: pa.RecordBatch, texts: Texts) -> dict:
            fps = np.array([fingerprint(texts.bytes_of(i)) for i in range(len(texts))], np.uint64)
            return {"fp": fps.view(np.int64)}

        return function

    return common.by_slice(docs, list(id_cols), text_col, make, [T.StructField("fp", T.LongType())])


def popcount(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x)


# --- the plan: parts and thresholds -------------------------------------------------------------


def grouped_bits(sample: np.ndarray, m: int) -> list[list[int]]:
    """64 bits in m parts of nearly equal width, each grown from a seed by correlation."""
    bits = ((sample[:, None] >> np.arange(BITS, dtype=np.uint64)) & np.uint64(1)).astype(np.float64)
    bits -= bits.mean(0) if len(bits) else 0
    spread = np.sqrt((bits**2).mean(0)) if len(bits) else np.zeros(BITS)
    with common.quiet():
        corr = np.abs(bits.T @ bits / max(1, len(bits)) / np.outer(spread, spread))
    corr = np.nan_to_num(corr, posinf=0, neginf=0)
    np.fill_diagonal(corr, 0)
    left, parts = list(range(BITS)), []
    for width in (len(x) for x in np.array_split(np.arange(BITS), m)):
        part = [max(left, key=lambda b: (corr[b, left].sum(), -b))]
        left.remove(part[0])
        while len(part) < width:
            part.append(max(left, key=lambda b: (corr[b, part].sum(), -b)))
            left.remove(part[-1])
        parts.append(sorted(part))
    return parts


def mask_of(bits: list[int]) -> int:
    return sum(1 << b for b in bits)


def flips(bits: list[int], radius: int) -> list[int]:
    """Masks of up to ``radius`` of the bits."""
    from itertools import combinations

    return [mask_of(c) for r in range(radius + 1) for c in combinations(bits, r)]


def allocation(costs: list[list[float]], total: int) -> tuple[float, list[int]]:
    """Least sum of costs[i][t_i + 1] with sum(t_i) = total; t_i from -1 up. By dynamic programming."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for row in costs:
        new: dict[int, tuple[float, list[int]]] = {}
        for had, (cost, chosen) in best.items():
            for k, more in enumerate(row):
                t = had + k - 1
                if t not in new or cost + more < new[t][0]:
                    new[t] = (cost + more, [*chosen, k - 1])
        best = new
    return best.get(total, (float("inf"), []))


def plan(sample: np.ndarray, n: int, tau: int = TAU) -> list[tuple[int, list[int]]]:
    """(mask of a part, flips of its keys) for each part that is used."""
    from math import comb

    x, y = np.triu_indices(min(len(sample), 2048), 1)
    pairs = sample[x] ^ sample[y]
    best: tuple[float, list[tuple[int, list[int]]]] = (float("inf"), [])
    for m in range(2, tau + 2):
        parts, costs = grouped_bits(sample, m), []
        for part in parts:
            near = popcount(pairs & np.uint64(mask_of(part)))
            row = [0.0]
            for t in range(tau - m + 2):
                keys = n * sum(comb(len(part), r) for r in range(t + 1))
                met = (near <= 2 * t).mean() if len(near) else 0.0  # both sides are keyed by their balls
                row.append(keys + n * n / 2 * (met + 2.0 ** -len(part) * sum(comb(len(part), r) for r in range(2 * t + 1))) / 50)
            costs.append(row)
        cost, chosen = allocation(costs, tau - m + 1)
        if cost < best[0]:
            best = (cost, [(mask_of(p), flips(p, t)) for p, t in zip(parts, chosen) if t >= 0])
    return best[1]


def subparts(mask: int, tau: int = TAU) -> list[int]:
    """The bits outside ``mask`` in tau + 1 parts, as masks."""
    free = [b for b in range(BITS) if not mask >> b & 1]
    return [mask_of(x.tolist()) for x in np.array_split(np.array(free, np.int64), tau + 1)]


# --- links ---------------------------------------------------------------------------------------


def links_in(fps: np.ndarray, tau: int) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links among different fingerprints of one key: (node, found node)."""
    left, a, b = fps.copy(), [], []
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            near = popcount(left ^ queue[-1]) <= tau
            at = queue.pop()
            if near.any():
                found = left[near]
                left = left[~near]
                a.append(np.full(len(found), at))
                b.append(found)
                queue += list(found)
    return (np.concatenate(a), np.concatenate(b)) if a else (fps[:0], fps[:0])


def key_links(keys: np.ndarray, fps: np.ndarray, tau: int) -> tuple[np.ndarray, np.ndarray]:
    """Links within the keys; rows are ordered by key."""
    cuts = np.flatnonzero(keys[1:] != keys[:-1]) + 1
    starts, ends = np.concatenate([[0], cuts]), np.concatenate([cuts, [len(keys)]])
    size = ends - starts
    a, b = [fps[:0]], [fps[:0]]
    small = np.repeat(size, size) <= 32
    for d in range(1, int(min(32, size.max(initial=0)))):
        i = np.flatnonzero((keys[:-d] == keys[d:]) & small[:-d])
        i = i[popcount(fps[i] ^ fps[i + d]) <= tau]
        a.append(fps[i])
        b.append(fps[i + d])
    for k in np.flatnonzero(size > 32).tolist():
        x, y = links_in(np.unique(fps[starts[k] : ends[k]]), tau)
        a.append(x)
        b.append(y)
    return np.concatenate(a), np.concatenate(b)


def links(nodes: DataFrame, *, tau: int = TAU, most: int = MOST, free: int = FREE) -> DataFrame:
    """(a, b), a < b: links enough to connect what is linked, each of at most ``tau`` bits. nodes: fp, all different."""
    spark = nodes.sparkSession
    sample = np.array([r.fp for r in nodes.orderBy(F.xxhash64("fp", F.lit(7)), "fp").limit(SAMPLE).collect()], np.int64).view(np.uint64)
    n = nodes.count()
    chosen = plan(sample, n, tau)

    def keyed(df: DataFrame, groups: list[tuple[int, list[int]]]) -> DataFrame:
        """One row for each node, part and flip."""
        options = [F.struct(F.lit(signed(mask)).alias("mask"), F.lit(signed(flip)).alias("flip")) for mask, fl in groups for flip in fl]
        return df.withColumn("o", F.explode(F.array(*options)))

    keys = keyed(nodes.select("fp"), chosen).select(
        "fp",
        F.col("o.mask").alias("mask"),
        F.col("o.mask").bitwiseAND(F.col("fp")).bitwiseXOR(F.col("o.flip")).alias("value"),
    )
    out, level = [], 0
    while True:
        keys = keys.withColumn("key", F.xxhash64("mask", "value"))
        masks = {r.mask & (2**64 - 1) for r in keys.select("mask").distinct().collect()} if level else {m for m, _ in chosen}
        splittable = [signed(m) for m in masks if BITS - m.bit_count() > free]
        big = keys.where(F.col("mask").isin(splittable)).groupBy("key").count().where(F.col("count") > most).select("key") if splittable else None
        if big is None or big.isEmpty():
            out.append(keys.select("key", "fp"))
            break
        big = common.cut(big)
        out.append(keys.join(big, "key", "left_anti").select("key", "fp"))
        deals = F.create_map(*[x for m in splittable for x in (F.lit(m), F.array(*[F.lit(signed(s)) for s in subparts(m & (2**64 - 1), tau)]))])
        # a sub-part is equal in both nodes, so the key stays exact: the old value and the sub-part's bits
        keys = keys.join(big, "key", "left_semi").withColumn("sub", F.explode(deals[F.col("mask")])).select(
            "fp", F.col("mask").bitwiseOR(F.col("sub")).alias("mask"), F.col("value").bitwiseOR(F.col("fp").bitwiseAND(F.col("sub"))).alias("value")
        )
        keys = common.cut(keys)
        level += 1
    rows = out[0]
    for more in out[1:]:
        rows = rows.unionByName(more)
    n_parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    dealt = rows.repartition(n_parts, "key").sortWithinPartitions("key")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept_k, kept_f = np.zeros(0, np.int64), np.zeros(0, np.uint64)
        for batch in batches:
            k = np.concatenate([kept_k, batch.column(0).to_numpy()])
            f = np.concatenate([kept_f, batch.column(1).to_numpy().view(np.uint64)])
            if not len(k):
                continue
            last = int(np.searchsorted(k, k[-1])) if len(k) else 0
            kept_k, kept_f = k[last:], f[last:]
            if last:
                yield edges(*key_links(k[:last], f[:last], tau))
        if len(kept_k):
            yield edges(*key_links(kept_k, kept_f, tau))

    def edges(x: np.ndarray, y: np.ndarray) -> pa.RecordBatch:
        x, y = x.view(np.int64), y.view(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["a", "b"])

    return dealt.mapInArrow(run, "a long, b long").where("a < b").distinct()


def signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


# --- components ----------------------------------------------------------------------------------


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of the edges (a < b); root is the least node reachable.

    Stars are built in turn around the least neighbour, of larger and of smaller neighbours; the
    edges stay as many as the nodes at most after the first turns, and a step ends in the shared folder.
    """
    edges = common.cut(edges)
    before = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("m").alias("x"), F.col("b").alias("y")).where("x < y").distinct()
        # from here an edge is (smaller x, larger y)
        least = large.groupBy("y").agg(F.min("x").alias("m"))
        small = large.join(least, "y")
        small = small.select(F.col("m").alias("a"), F.col("y").alias("b")).unionByName(small.where("x > m").select(F.col("m").alias("a"), F.col("x").alias("b")))
        edges = common.cut(small.distinct())
        state = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s")).first()
        if state == before or not state.n:
            return edges.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(edges.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())
        before = state


def rooted(nodes: DataFrame, *, tau: int = TAU, most: int = MOST) -> DataFrame:
    """The nodes with the root of each one's component. nodes: fp, all different, and other columns."""
    roots = components(links(nodes, tau=tau, most=most))
    return nodes.join(roots, nodes.fp == roots.node, "left").select(*nodes.columns, F.coalesce("root", "fp").alias("root"))


def near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tau: int = TAU, most: int = MOST) -> DataFrame:
    """For each document row: its id, fp, component_id."""
    prints = common.cut(fingerprints(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), id_cols=("id",)))
    nodes = common.cut(prints.groupBy("fp").agg(F.min("id").alias("first_id")))
    placed = rooted(nodes, tau=tau, most=most)
    least = placed.groupBy("root").agg(F.min("first_id").alias("component_id"))
    by_fp = placed.join(least, "root").select("fp", "component_id")
    return prints.join(by_fp, "fp").select(F.col("id").alias(id_col), "fp", "component_id")


def without_copies(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row of each component, the one with the least id, with all columns.

    Rows without id stand behind all others; among rows of one id the shortest text stays, then the
    one of the least hash. Rows of the same id, length and 64-bit hash of the text count as copies. Rows are
    aggregated before they are dealt, so that many rows of one key or fingerprint are few rows in its task.
    """
    id_, text = F.col(f"`{id_col}`"), F.col(f"`{text_col}`")
    made = {"none": id_.isNull(), "id": F.coalesce(id_, F.lit(0)), "n": F.coalesce(F.length(text), F.lit(-1)), "h": F.xxhash64(text)}
    key, columns = list(made), [c.alias(k) for k, c in made.items()]
    prints = fingerprints(docs.select(*columns, text.alias("text")), id_cols=tuple(key))
    nodes = common.cut(prints.groupBy("fp").agg(F.min(F.struct(*key)).alias("first")))
    stay = rooted(nodes, **options).groupBy("root").agg(F.min("first").alias("first")).select("first.*")
    one = docs.select(*columns, F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")).groupBy(*key).agg(F.first("row").alias("row"))
    return one.join(stay, key, "left_semi").select("row.*")


def op7(spark, sf_dir) -> DataFrame:
    found = near_duplicates(common.table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
