"""SimHash near-duplicates by a binary trie self-join.

Fingerprints.  A-Z is lowered, words are runs without ASCII blanks, shingles are 4 words joined by blanks (fewer words: the
whole sequence), each shingle is hashed with XXH64 (seed 42), and a fingerprint bit is set if it is set in over half the
hashes.  No words: fingerprint zero, linked like any other.

Self-join.  Two fingerprints link at `max_bits` or fewer differing bits.  The 64 bits are cut into max_bits + a blocks; a
linked pair agrees on at least a blocks.  For every choice of a blocks the distinct fingerprints, with those blocks moved
to the front, form one binary trie whose upper part is dealt over the cluster by the chosen blocks.  Inside a task all tries
are walked level by level: pairs of nodes (ranges of the sorted fingerprints) go down together, differing bits add up, and
a pair ends as soon as it exceeds the budget; small pairs are compared directly.  Only a spanning forest of the links leaves
a task.  Subtries above `HOT` fingerprints are cut into salted parts, and every pair of parts is a task of its own.

Components.  Every round draws new random priorities (hashes of node and round); each node moves to the neighbour of lowest
priority, two pointer jumps shorten the way, and edges are contracted to where their ends went.  A node with neighbours stays
only if its priority is the lowest around it, at most one in two on average, whatever the graph and the numbers of its nodes:
the rounds grow with the logarithm of the largest component.  Mappings are composed backwards.  A task's forest is a path
through each component, so no fingerprint has more edges than twice the tries it is in.

Defined results: exact copies share a fingerprint and never enter the join twice; null doc_id rows get the component of their
fingerprint; a component whose doc_ids are all null has a null id.  Empty table: empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate, combinations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import documents, drop_kept, extended, plain, ship, written

SHINGLE = 4
MAX_BITS = 4
HOT = 8192
DIRECT = 64  # products of node sizes compared at once
JUMPS = 2  # pointer jumps a round
FRONTIER = 1 << 19  # node pairs walked at once


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """Unsigned 64-bit SimHash of a text."""
    import numpy as np
    import xxhash

    words = text.encode().lower().split()  # bytes: lowers A-Z only, splits at ASCII blanks only
    if not words:
        return 0
    line, n = b" ".join(words), len(words)
    digest = xxhash.xxh64_intdigest
    if n <= shingle:
        hashes = [digest(line, 42)]
    else:
        ends = list(accumulate(len(w) + 1 for w in words))
        starts = [0, *ends[: n - shingle]]
        hashes = [digest(line[a : b - 1], 42) for a, b in zip(starts, ends[shingle - 1 :])]
    count = np.zeros(64, np.int64)
    whole = np.array(hashes, dtype="<u8")
    for at in range(0, len(whole), 1 << 16):
        bits = np.unpackbits(whole[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        count += bits.sum(0, dtype=np.int64)
    set_bits = (2 * count > len(whole)).astype(np.uint8)
    return int.from_bytes(np.packbits(set_bits, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        drop_kept()
        for batch in batches:
            found = np.array([fingerprint(t.as_py(), shingle) for t in batch.column(1)], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], names=["doc_id", "fp"])

    return plain(docs, "doc_id", "text").mapInArrow(run, extended(docs.select("doc_id").schema, "fp long"))


def block_scheme(n: int, max_bits: int = MAX_BITS) -> tuple[list[int], int]:
    """Widths of the blocks, and how many of them must agree, so that tries dealt out stay small at any n."""
    for agree in range(1, 5):
        m = max_bits + agree
        widths = [64 // m + (i < 64 % m) for i in range(m)]
        if n >> (agree * (64 // m)) <= 256:
            break
    return widths, agree


def _turned(fp, widths: list[int], chosen: tuple[int, ...]):
    """numpy uint64 fingerprints with the chosen blocks moved to the front."""
    import numpy as np

    out = np.zeros_like(fp)
    starts = [sum(widths[:i]) for i in range(len(widths))]
    for i in [*chosen, *(j for j in range(len(widths)) if j not in chosen)]:
        w = np.uint64(widths[i])
        out = (out << w) | ((fp >> np.uint64(64 - starts[i] - widths[i])) & np.uint64((1 << widths[i]) - 1))
    return out


def _dealt(nodes: DataFrame, widths: list[int], agree: int) -> DataFrame:
    """(fp, trie, front, turned) for every choice of blocks."""
    ship(nodes.sparkSession)
    choices = list(combinations(range(len(widths)), agree))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for batch in batches:
            fp = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for k, chosen in enumerate(choices):
                turned = _turned(fp, widths, chosen)
                front = turned >> np.uint64(64 - sum(widths[i] for i in chosen))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(len(fp), k, np.int32)), pa.array(front.view(np.int64)), pa.array(turned.view(np.int64))], names=["fp", "trie", "front", "turned"])

    return nodes.mapInArrow(run, "fp long, trie int, front long, turned long")


def walk(turned, starts_a, stops_a, starts_b, stops_b, max_bits: int, first_bit: int) -> tuple:
    """Linked pairs of positions, by walking pairs of trie nodes down together.

    `turned` is sorted inside each range [start, stop); a range paired with itself is walked once for each unordered pair.
    """
    import numpy as np

    left, right = [], []
    stack = [(first_bit, starts_a, stops_a, starts_b, stops_b, np.zeros(len(starts_a), np.int64))]
    ones: dict[int, object] = {}
    while stack:
        depth, a0, a1, b0, b1, diff = stack.pop()
        if len(a0) > FRONTIER:
            half = len(a0) // 2
            stack += [(depth, a0[:half], a1[:half], b0[:half], b1[:half], diff[:half]), (depth, a0[half:], a1[half:], b0[half:], b1[half:], diff[half:])]
            continue
        small = ((a1 - a0) * (b1 - b0) <= DIRECT) | (depth >= 64)
        if small.any():
            i, j = _products(a0[small], a1[small], b0[small], b1[small])
            linked = (np.bitwise_count(turned[i] ^ turned[j]) <= max_bits) & (i < j)
            left.append(i[linked])
            right.append(j[linked])
            keep = ~small
            a0, a1, b0, b1, diff = a0[keep], a1[keep], b0[keep], b1[keep], diff[keep]
        if not len(a0):
            continue
        if depth not in ones:
            ones[depth] = np.concatenate([[0], np.cumsum((turned >> np.uint64(63 - depth)) & np.uint64(1), dtype=np.int64)])
        c = ones[depth]
        am, bm = a1 - (c[a1] - c[a0]), b1 - (c[b1] - c[b0])
        own = (a0 == b0) & (a1 == b1)
        other = ~own
        parts = [(a0, am, b0, bm, diff), (am, a1, bm, b1, diff), (a0, am, bm, b1, diff + 1), (am[other], a1[other], b0[other], bm[other], diff[other] + 1)]
        na0, na1, nb0, nb1, nd = (np.concatenate(x) for x in zip(*parts))
        live = (na1 > na0) & (nb1 > nb0) & (nd <= max_bits)
        stack.append((depth + 1, na0[live], na1[live], nb0[live], nb1[live], nd[live]))
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *left]), np.concatenate([none, *right])


def _products(a0, a1, b0, b1) -> tuple:
    """All (i, j) with i in [a0, a1) and j in [b0, b1), range pair by range pair."""
    import numpy as np

    na, nb = a1 - a0, b1 - b0
    size = na * nb
    which = np.repeat(np.arange(len(size)), size)
    k = np.arange(len(which)) - np.repeat(np.cumsum(size) - size, size)
    return a0[which] + k // nb[which], b0[which] + k % nb[which]


def forest(n: int, left, right):
    """For each of n positions the smallest position it is connected with."""
    import numpy as np

    root = np.arange(n)
    while len(left):
        a, b = root[left], root[right]
        low = np.minimum(a, b)
        np.minimum.at(root, a, low)
        np.minimum.at(root, b, low)
        while True:
            jumped = root[root]
            if (jumped == root).all():
                break
            root = jumped
        apart = root[left] != root[right]
        left, right = left[apart], right[apart]
    return root


def links(nodes: DataFrame, n: int, max_bits: int = MAX_BITS) -> DataFrame:
    """(u, v): links between distinct fingerprints `nodes(fp)`, a spanning forest of each task's links."""
    widths, agree = block_scheme(n, max_bits)
    dealt = _dealt(nodes, widths, agree)
    hot = dealt.groupBy("trie", "front").agg(F.count(F.lit(1)).alias("size")).where(F.col("size") > HOT)
    cells = dealt.join(hot, ["trie", "front"], "left").withColumn("parts", F.coalesce(F.ceil(F.col("size") / HOT), F.lit(1)).cast("int"))
    cells = cells.withColumn("salt", F.pmod(F.xxhash64("fp"), F.col("parts")).cast("int"))
    # a part meets every part: the cell (i, j), i <= j, holds parts i and j
    cells = cells.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    cells = cells.select("fp", "turned", "trie", "front", F.least("salt", "with").alias("i"), F.greatest("salt", "with").alias("j"), (F.col("salt") > F.col("with")).cast("int").alias("side"))
    cells = cells.repartition("trie", "front", "i", "j").sortWithinPartitions("trie", "front", "i", "j", "side")
    ship(nodes.sparkSession)
    first_bit = agree * (64 // len(widths))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        def solved(block: list) -> pa.RecordBatch:
            fp, turned, *keys, side = (np.concatenate([b.column(k).to_numpy(zero_copy_only=False) for b in block]) for k in range(7))
            turned = turned.view(np.uint64)
            group = np.concatenate([[True], np.any([k[1:] != k[:-1] for k in keys], axis=0)]).cumsum() - 1
            order = np.lexsort((turned, side, group))
            fp, turned, group, side, i, j = fp[order], turned[order], group[order], side[order], keys[2][order], keys[3][order]
            starts = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
            stops = np.concatenate([starts[1:], [len(fp)]])
            middle = stops - np.add.reduceat(side.astype(np.int64), starts)
            own = i[starts] == j[starts]
            a, b = walk(turned, starts, np.where(own, stops, middle), np.where(own, starts, middle), stops, max_bits, first_bit)
            root = forest(len(fp), a, b)
            # neighbours in a component, in the order of their numbers: a path has no hub
            order = np.lexsort((fp, root))
            same = root[order][1:] == root[order][:-1]
            pairs = np.stack([fp[order][:-1][same], fp[order][1:][same]], 1)
            pairs = np.unique(pairs[pairs[:, 0] != pairs[:, 1]], axis=0)
            return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0].copy()), pa.array(pairs[:, 1].copy())], names=["u", "v"])

        held: list = []
        rows = 0
        for batch in batches:
            # groups come whole: a block ends where the last group of a batch begins
            if held and rows >= 1 << 18:
                key = [held[-1].column(k)[held[-1].num_rows - 1].as_py() for k in range(2, 6)]
                same = np.all([batch.column(k).to_numpy(zero_copy_only=False) == key[k - 2] for k in range(2, 6)], axis=0)
                n_same = int(same.sum())
                if n_same < batch.num_rows:
                    yield solved([*held, batch.slice(0, n_same)])
                    held, rows, batch = [], 0, batch.slice(n_same)
            held.append(batch)
            rows += batch.num_rows
        if rows:
            yield solved(held)

    return cells.select("fp", "turned", "trie", "front", "i", "j", "side").mapInArrow(run, "u long, v long")


def components(edges: DataFrame) -> DataFrame:
    """(node, root): for every node of the edges (u, v) one common node of its component."""
    mappings: list[DataFrame] = []
    ordered = lambda e, u, v: e.where(f"{u} <> {v}").select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).distinct()
    edges = written(ordered(edges, "u", "v"), "edges")
    while not edges.isEmpty():
        drawn = lambda c: F.struct(F.xxhash64(F.lit(len(mappings)), c).alias("p"), F.col(c).alias("id"))
        both = edges.union(edges.select("v", "u"))
        step = both.groupBy("u").agg(F.min(drawn("v")).alias("m")).select(F.col("u").alias("node"), F.least(drawn("u"), "m")["id"].alias("root"))
        step = written(step, "step")
        for _ in range(JUMPS):
            step = step.join(step.select(F.col("node").alias("root"), F.col("root").alias("next")), "root").select("node", F.col("next").alias("root"))
        step = written(step, "map")
        mappings.append(step)
        ends = edges.join(step.select(F.col("node").alias("u"), F.col("root").alias("ru")), "u").join(step.select(F.col("node").alias("v"), F.col("root").alias("rv")), "v")
        edges = written(ordered(ends, "ru", "rv"), "edges")
    if not mappings:
        return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
    out = mappings.pop()
    while mappings:
        later = out.select(F.col("node").alias("root"), F.col("root").alias("next"))
        out = mappings.pop().join(later, "root", "left").select("node", F.coalesce("next", "root").alias("root"))
    return written(out, "components")


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, max_bits: int = MAX_BITS) -> DataFrame:
    """(doc_id, fp, component_id): smallest doc_id reachable over links."""
    prints = written(fingerprints(docs, shingle), "fingerprints")
    nodes = written(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "nodes")
    found = components(links(nodes.select("fp"), nodes.count(), max_bits))
    placed = nodes.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    ids = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    by_print = placed.join(ids, "root").select("fp", "component_id")
    return prints.join(by_print, "fp").select("doc_id", "fp", "component_id")


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(documents(spark, sf_dir))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


QUERIES = {"op6_simhash": op6_simhash}
