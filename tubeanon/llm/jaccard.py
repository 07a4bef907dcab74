"""N-gram Jaccard join: size-aware, heavy and light sets apart, exact.

A document's set is its distinct K-word shingles, as 64-bit hashes; equal sets are one class from the start.

Light sets (of at most `bound` shingles): every subset of c shingles is enumerated for each overlap c that two sets of these
sizes need. Sets that share a c-subset overlap in c, so the least set of a subset's list is linked to all others of fitting
size and no check follows. A batch sends on its least set, and each other one that neither fits with it nor is linked already.

Heavy sets: inverted lists over prefix tokens. Under one global order, frequent shingles last, two sets of similarity T share
a token among the first n - ceil(T n) + 1 of each. Within a batch of documents, sets of a list whose sizes lie in one narrow
band are checked against the band's least set at once; one set for each band goes on, as head. Over the cluster a list of at
most SHORT heads that stand for themselves has all its pairs checked where the token can be their first common one. In a
longer list each head is checked against the one before it, unless the step in size rules out every link across it. So a
list costs its length and never all its pairs.

A longer list whose neighbours all end up in one component is done. The others are scanned: lists with the same largest
component make up a bundle, each set once, and bundles beyond a block are dealt by size and hash. Sets outside the largest
component probe the block's sets, first by signatures; what these can't rule out meets in an index of whole sets, and what
leaves a task is one link for each two components that it joins. No pair is ever a row here, so a large group of near copies
with many near misses costs arithmetic and no shuffle; every similar pair of different components meets in some block.

The boundary is chosen by cost: the bytes that either way would move, over the histogram of set sizes.

What is broadcast is bounded: the ORDERED most frequent shingles, and a filter of 2^FILTER_BITS bits.

Defined results: null, empty or blank text has an empty set and is linked with nothing; repeated rows share a class; an empty
table gives none; a text of fewer than K words is one shingle; a text of any length is one set, and a task holds GROUP shingles or one
such set; ties between sets of one size go to the smaller class; ids must cast to long; further columns are ignored. `keep_one`
keeps rows without an id, and further columns of any name.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Words, chunks, free_name, materialise, mix, shingles
from .components import components
from .substringdedup import bit_filter, passes

K, PERCENT = 5, 80
#: GROUP: shingles of the documents that a task looks at together; its memory follows it, whatever a batch holds.
#: BLOCK: shingles of the sets that an index or a table of signatures holds at once.
ORDERED, LOCAL_COUNT, FILTER_BITS, LIGHT_MOST, BAND, GROUP, SHORT, BLOCK = 1 << 17, 4, 26, 16, 1.1, 1_500_000, 6, 400_000


def needed(a: int, b: int, percent: int) -> int:
    """Least overlap of sets of a and b elements with 100 * overlap >= percent * union."""
    return -(-percent * (a + b) // (100 + percent))


def prefix_size(n: np.ndarray, percent: int) -> np.ndarray:
    return n - (-(-percent * n // 100)) + 1


def sets_of(buf: np.ndarray, at: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, shingle) sorted and distinct, and each text's set size and set hash."""
    value, doc = shingles(Words(buf, at, lower=True), k)
    cut = np.searchsorted(doc, np.arange(at.size)).tolist()
    for a, b in zip(cut[:-1], cut[1:]):  # many short sorts in place are far cheaper than one over two keys
        if b - a > 1:
            value[a:b].sort()
    keep = np.ones(doc.size, bool)
    keep[1:] = (doc[1:] != doc[:-1]) | (value[1:] != value[:-1])
    doc, value = doc[keep], value[keep]
    n = np.bincount(doc, minlength=at.size - 1)
    total = np.concatenate([[np.uint64(0)], np.cumsum(mix(value ^ np.uint64(0x5851F42D4C957F2D)), dtype=np.uint64)])
    cut = np.searchsorted(doc, np.arange(at.size))
    return doc, value, n, mix((total[cut[1:]] - total[cut[:-1]]) ^ mix(n.astype(np.uint64))).view(np.int64)


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Exact check of two sorted sets."""
    if 100 * min(a.size, b.size) < percent * max(a.size, b.size):
        return False
    at = np.minimum(np.searchsorted(a, b), a.size - 1)
    common = int(np.count_nonzero(a[at] == b))
    return 100 * common >= percent * (a.size + b.size - common)


def signature(value: np.ndarray) -> bytes:
    """A bitmap of n to 2n bits of a set's hashed elements (64 at least); halves fold onto each other, so sizes compare."""
    m = max(64, 1 << int(value.size - 1).bit_length()) if value.size else 64
    bits = np.zeros(m, np.uint8)
    bits[(mix(value) & np.uint64(m - 1)).astype(np.int64)] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def may_be_similar(a: bytes, n_a: int, b: bytes, n_b: int, percent: int) -> bool:
    """False only if the sets can't reach the threshold: a bit of one that the other lacks is an element that it lacks."""
    x, y = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
    while x.size > y.size:
        x = x[: x.size // 2] | x[x.size // 2 :]
    while y.size > x.size:
        y = y[: y.size // 2] | y[y.size // 2 :]
    most = min(n_a - int(np.bitwise_count(x & ~y).sum()), n_b - int(np.bitwise_count(y & ~x).sum()))
    return most >= needed(n_a, n_b, percent)


def shingle_sets(docs: DataFrame, id_col: str, text_col: str, k: int) -> DataFrame:
    """kind 0: (doc, n, cid, bits), each document's set size, class and signature; kind 1: (shingle, -, count), frequent within a batch."""

    def often(held: list[np.ndarray]) -> pa.RecordBatch:
        value, count = np.unique(np.concatenate(held), return_counts=True)
        value, count = value[count >= LOCAL_COUNT], count[count >= LOCAL_COUNT]
        held.clear()
        return pa.RecordBatch.from_arrays(
            [pa.array(np.ones(value.size, np.int32)), pa.array(value.view(np.int64)), pa.array(count * 0), pa.array(count), pa.nulls(value.size, pa.binary())],
            names,
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        for batch in batches:
            for lo, hi, buf, at in chunks(batch.column(1)):
                _, value, n, cid = sets_of(buf, at, k)
                held.append(value)
                cut = np.cumsum(n) - n
                bits = pa.array([signature(value[a : a + m]) for a, m in zip(cut.tolist(), n.tolist())], pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(hi - lo, np.int32)), batch.column(0).slice(lo, hi - lo), pa.array(n), pa.array(cid), bits], names)
                if sum(v.size for v in held) > 2 * GROUP:
                    yield often(held)
        if held:
            yield often(held)

    names = ["kind", "doc", "n", "cid", "bits"]
    return docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long"), text_col).mapInArrow(run, "kind int, doc long, n long, cid long, bits binary")


def light_bound(sizes: dict[int, int], percent: int, most: int = LIGHT_MOST) -> int:
    """The boundary of least cost in bytes moved: subset keys for light sets; prefix tokens and checks of whole sets else."""
    row, checks = 24, 2
    light = {n: row * sum(comb(n, c) for c in range(-(-percent * n // 100), n + 1)) for n in range(1, most + 1)}
    prefix = {n: row * int(prefix_size(np.array(n), percent)) for n in range(1, most + 1)}
    heavy = {n: prefix[n] + checks * 16 * n for n in prefix}

    def cost(b: int) -> int:
        edge = -(-percent * (b + 1) // 100)
        return sum(h * (light[n] + (prefix[n] if n >= edge else 0) if n <= b else heavy[n]) for n, h in sizes.items() if 1 <= n <= most)

    return min(range(most + 1), key=lambda b: (cost(b), b))


def subset_keys(value: np.ndarray, percent: int) -> tuple[list[int], list[int]]:
    """Hashes of all c-subsets of a small set, and their c."""
    n, keys, sizes = value.size, [], []
    v = mix(np.sort(value))
    for c in range(-(-percent * n // 100), n + 1):
        pick = np.array(list(combinations(range(n), c)), np.int64)
        keys.append(mix(v[pick].sum(axis=1, dtype=np.uint64) ^ mix(np.full(len(pick), c, np.uint64) + np.uint64(77))))
        sizes.append(np.full(len(pick), c, np.int64))
    return np.concatenate(keys), np.concatenate(sizes)


def band_of(size: np.ndarray) -> np.ndarray:
    """Sizes of one band differ by less than the factor BAND."""
    return np.floor(np.log(np.maximum(size, 1)) / np.log(BAND) + 1e-9).astype(np.int64)


class Prefixes:
    """Picks each set's prefix under the global order: shingles outside the frequent table by hash, then the table's by rank."""

    def __init__(self, value: np.ndarray, rank: np.ndarray):
        self.value, self.rank = value, rank
        self.maybe = np.zeros(1 << 22, bool)
        self.maybe[(value & np.uint64((1 << 22) - 1)).astype(np.int64)] = True

    def levels(self, value: np.ndarray) -> np.ndarray:
        out = np.zeros(value.size, np.int64)
        hit = np.flatnonzero(self.maybe[(value & np.uint64((1 << 22) - 1)).astype(np.int64)])
        if hit.size and self.value.size:
            at = np.minimum(np.searchsorted(self.value, value[hit]), self.value.size - 1)
            out[hit] = np.where(self.value[at] == value[hit], self.rank[at], 0)
        return out

    def pick(self, doc: np.ndarray, value: np.ndarray, want: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The first want[d] shingles of each text d: where they stand, and their places under the order."""
        level = self.levels(value)
        plain = level == 0
        seen = np.concatenate([[0], np.cumsum(plain)])
        first = np.searchsorted(doc, np.arange(want.size + 1))
        nth = seen[:-1] - seen[first[doc]]
        picked = [np.flatnonzero(plain & (nth < want[doc]))]
        places = [nth[picked[0]]]
        short = np.flatnonzero(seen[first[1:]] - seen[first[:-1]] < want)
        for d in short.tolist():
            rows = np.flatnonzero(~plain[first[d] : first[d + 1]]) + first[d]
            rows = rows[np.lexsort((value[rows], level[rows]))]
            before = int(seen[first[d + 1]] - seen[first[d]])
            picked.append(rows[: want[d] - before])
            places.append(before + np.arange(picked[-1].size))
        return np.concatenate(picked), np.concatenate(places)


def settle_batch(sets: list[np.ndarray], pairs: np.ndarray, sure: np.ndarray, percent: int) -> np.ndarray:
    """Checks pairs (m x 2 positions) of a batch, skipping those connected already: each set's root."""
    joined = Joined(len(sets))
    for j, (a, b) in enumerate(pairs.tolist()):
        x, y = joined.root(a), joined.root(b)
        if x != y and (sure[j] or similar(sets[a], sets[b], percent)):
            joined.join(x, y)
    return joined.roots()


class Joined:
    """Components of n sets within a task; a component's root is its least place."""

    def __init__(self, n: int):
        self.parent = list(range(n))

    def root(self, i: int) -> int:
        parent = self.parent
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    def join(self, a: int, b: int) -> None:
        a, b = self.root(a), self.root(b)
        self.parent[max(a, b)] = min(a, b)

    def roots(self) -> np.ndarray:
        return np.array([self.root(i) for i in range(len(self.parent))], np.int64)


#: What a row of the lists is: a set that goes on (CROWD: with others behind it), a link found in a batch, a set beside the
#: head of its band, neighbours that this token can't decide.
HEAD, LINK, BESIDE, OPEN, CROWD = 0, 1, 2, 3, 4


def list_rows(docs: DataFrame, id_col: str, text_col: str, k: int, percent: int, bound: int, frequent: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """Inverted-list rows (token, cid, size, place, c, state) with rep, rep_size for what a batch settled; c > 0 for subsets of light sets."""
    sent = docs.sparkSession.sparkContext.broadcast(frequent)
    edge = -(-percent * (bound + 1) // 100)
    names = ["token", "cid", "size", "place", "c", "state", "rep", "rep_size"]

    def settle(sets: list[np.ndarray], cids: list[int], held: list) -> pa.RecordBatch:
        token, own, c, at = (np.concatenate(x) for x in zip(*held))
        cid, size = np.array(cids, np.int64), np.array([x.size for x in sets], np.int64)
        # Groups of one token and band (one token for subsets), the least set first.
        band = np.where(c > 0, -1, band_of(size)[own])
        place = np.lexsort((cid[own], size[own], token))
        t, g = token[place], band[place]
        first = np.ones(t.size, bool)
        first[1:] = (t[1:] != t[:-1]) | (g[1:] != g[:-1])
        rep = place[np.flatnonzero(first)][np.cumsum(first) - 1][~first]
        other = place[~first]
        fits = (c[other] == 0) | (percent * (size[own[other]] + size[own[rep]]) <= (100 + percent) * c[other])
        loose, other, rep = other[~fits], other[fits], rep[fits]
        codes, which = np.unique(own[rep] * len(sets) + own[other], return_inverse=True)
        pairs = np.stack(np.divmod(codes, len(sets)), 1)
        sure = np.zeros(len(pairs), bool)
        sure[which[c[other] > 0]] = True
        root = settle_batch(sets, pairs, sure, percent)
        # A set that doesn't fit with its subset's least set here may fit with a smaller one elsewhere, so it goes on too: the
        # least of each component of such a list, as a set that fits with a larger one fits with this one.
        firsts = place[first]
        crowd = np.diff(np.append(np.flatnonzero(first), place.size)) > 1
        heavy = c[firsts] == 0
        subsets = np.concatenate([firsts[~heavy], loose])
        subsets = subsets[np.lexsort((cid[own[subsets]], size[own[subsets]], root[own[subsets]], token[subsets]))]
        t, g = token[subsets], root[own[subsets]]
        least = np.ones(t.size, bool)
        least[1:] = (t[1:] != t[:-1]) | (g[1:] != g[:-1])
        subsets = subsets[least]
        head, kind = np.concatenate([firsts[heavy], subsets]), np.concatenate([np.where(crowd[heavy], CROWD, HEAD), np.full(subsets.size, HEAD)])
        near = np.argsort(head)  # in order of the sets, so that their ids compress to runs
        head, kind = head[near], kind[near]
        listed = c[other] == 0
        other, rep = other[listed], rep[listed]
        linked = np.flatnonzero(root != np.arange(root.size))
        none = np.zeros(linked.size, np.int64)
        state = np.concatenate([kind, none + LINK, np.full(other.size, BESIDE)])
        u = np.concatenate([own[head], linked, own[other]])
        v = np.concatenate([np.zeros(head.size, np.int64), root[linked], own[rep]])
        key = np.concatenate([token[head].view(np.int64), cid[linked], token[other].view(np.int64)])
        small = [pa.array(np.concatenate(x), pa.int32()) for x in ((at[head], none, at[other]), (c[head], none, np.zeros(other.size, np.int64)))]
        alone = (state == HEAD) | (state == CROWD)
        return pa.RecordBatch.from_arrays(
            [
                pa.array(key), pa.array(cid[u]), pa.array(size[u], pa.int32()), *small, pa.array(state, pa.int32()),
                pa.array(cid[v], pa.int64(), mask=alone), pa.array(size[v], pa.int32(), mask=alone),
            ],
            names,
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = Prefixes(*sent.value)
        sets, cids, held, done, total = [], [], [], set(), 0
        for batch in batches:
            for _, _, buf, at in chunks(batch.column(0)):
                doc, value, n, cid = sets_of(buf, at, k)
                cut = np.searchsorted(doc, np.arange(n.size + 1))
                number, want = np.full(n.size, -1), np.zeros(n.size, np.int64)
                for d, x in enumerate(cid.tolist()):  # one of each class in a group of documents
                    if n[d] and x not in done:
                        done.add(x)
                        number[d] = len(sets)
                        sets.append(value[cut[d] : cut[d + 1]])
                        cids.append(x)
                fresh = np.flatnonzero(number >= 0)
                heavy = fresh[n[fresh] >= min(edge, bound + 1)]
                want[heavy] = prefix_size(n[heavy], percent)
                pick, place = order.pick(doc, value, want)
                held.append((value[pick], number[doc[pick]], np.zeros(pick.size, np.int64), place))
                for d in fresh[n[fresh] <= bound].tolist():
                    keys, c = subset_keys(value[cut[d] : cut[d + 1]], percent)
                    held.append((keys, np.full(keys.size, number[d]), c, np.zeros(keys.size, np.int64)))
                total += value.size
                if total > GROUP and sets:
                    yield settle(sets, cids, held)
                    sets, cids, held, done, total = [], [], [], set(), 0
        if sets:
            yield settle(sets, cids, held)

    return docs.select(text_col).mapInArrow(run, "token long, cid long, size int, place int, c int, state int, rep long, rep_size int")


def list_edges(rows: DataFrame, percent: int) -> DataFrame:
    """(token, u, u_size, v, v_size, state, scan): pairs of neighbours in a list. state HEAD: to be checked; LINK: settled;
    BESIDE: a set and the head of its band; OPEN: not decided here. scan: the list may hold pairs that aren't among these.

    Only heads are shuffled, as three numbers each.
    """
    settled = rows.where(F.col("state").isin(LINK, BESIDE)).select(
        "token", F.col("cid").alias("u"), F.col("size").alias("u_size"), F.col("rep").alias("v"), F.col("rep_size").alias("v_size"), "state",
        (F.col("state") == BESIDE).alias("scan"),
    )
    # Size, c (5 bits), crowd (1) and place (20) in one number that sorts by size.
    place = F.least(F.col("place"), F.lit((1 << 20) - 1)).cast("long")
    crowd = (F.col("state") == CROWD).cast("long")
    heads = rows.where(F.col("state").isin(HEAD, CROWD)).select(
        "token", "cid", (((F.col("size").cast("long") * 32 + F.col("c")) * 2 + crowd) * (1 << 20) + place).alias("meta"),
    )
    w = Window.partitionBy("token").orderBy("meta", "cid")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    bits = lambda m, at, width: F.shiftright(m, at).bitwiseAND((1 << width) - 1).cast("int")
    entry, subset = F.struct("meta", "cid"), bits("meta", 21, 5) > 0
    scan = (F.count("*").over(whole) > SHORT) | (F.max(bits("meta", 20, 1)).over(whole) > 0)
    before = F.when(subset, F.array(F.first(entry).over(w))).when(F.col("scan"), F.array(F.lag(entry).over(w))).otherwise(F.array(*(F.lag(entry, i).over(w) for i in range(1, SHORT))))
    met = heads.withColumn("scan", scan & ~subset).withColumn("before", before).withColumn("other", F.explode("before")).where(F.col("other.cid") != F.col("cid"))
    part = lambda m: (F.shiftright(m, 26).cast("int"), bits(m, 0, 20))
    (n, i), (m, j) = part(F.col("meta")), part(F.col("other.meta"))
    met = met.select(
        "token", F.col("cid").alias("u"), n.alias("u_size"), (n - i).alias("u_rest"), F.col("other.cid").alias("v"), m.alias("v_size"),
        (m - j).alias("v_rest"), bits("meta", 21, 5).alias("c"), "scan",
    )
    fits = percent * (F.col("u_size") + F.col("v_size")) <= (100 + percent) * F.col("c")
    # A step in size that no two members can bridge, even those that a head stands for, separates the list.
    bridged = BAND * 100 * F.least("u_size", "v_size") >= percent * F.greatest("u_size", "v_size")
    first = compatible("u_size", "u_rest", "v_size", "v_rest", percent)
    met = met.where(F.when(F.col("c") > 0, fits).when(F.col("scan"), bridged).otherwise(first))
    state = F.when(F.col("c") > 0, LINK).when(first, HEAD).otherwise(OPEN)
    return settled.unionByName(met.select("token", "u", "u_size", "v", "v_size", state.alias("state"), "scan"))


def compatible(n: str, n_rest: str, m: str, m_rest: str, percent: int):
    """Whether two sets of a list can be similar with this token as their first common one: every similar pair meets so once.
    The rest is how many shingles are left from the token on."""
    like = 100 * F.least(n, m) >= percent * F.greatest(n, m)
    return like & (percent * (F.col(n) + F.col(m)) <= (100 + percent) * F.least(n_rest, m_rest))


def packed_sets(docs: DataFrame, wanted: np.ndarray, id_col: str, text_col: str, k: int) -> DataFrame:
    """(cid, members): the sorted shingles of each wanted document; a filter decides, so a few more may come."""

    sent = docs.sparkSession.sparkContext.broadcast(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            texts = batch.column(1).filter(pa.array(passes(sent.value, mix(ids.view(np.uint64)))))
            for _, _, buf, at in chunks(texts):
                doc, value, n, cid = sets_of(buf, at, k)
                cut = np.searchsorted(doc, np.arange(n.size + 1))
                rows = np.flatnonzero(n)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(cid[rows]), pa.array([value[cut[d] : cut[d + 1]].tobytes() for d in rows.tolist()], pa.binary())], ["cid", "members"],
                )

    return docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long"), text_col).mapInArrow(run, "cid long, members binary")


def class_filter(classes: DataFrame, wanted: DataFrame) -> np.ndarray:
    """A bit filter of the least document of each wanted class: one document stands for all copies."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            d = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(mix(d.view(np.uint64)).view(np.int64))], ["h"])

    return bit_filter(classes.join(wanted, "cid", "left_semi").select("doc").mapInArrow(run, "h long"), FILTER_BITS)


def sets_of_classes(classes: DataFrame, wanted: DataFrame, docs: DataFrame, id_col: str, text_col: str, k: int) -> DataFrame:
    """One packed set for each wanted class (column cid), written down."""
    found = packed_sets(docs, class_filter(classes, wanted), id_col, text_col, k)
    # Two documents of one class may pass the filter: one is enough.
    return materialise(found.join(wanted, "cid", "left_semi").dropDuplicates(["cid"]), "sets")


def check_pairs(pairs: DataFrame, docs: DataFrame, classes: DataFrame, id_col: str, text_col: str, k: int, percent: int) -> DataFrame:
    """(u, v, linked): signatures rule most pairs out, exactly; the rest is decided on whole sets."""

    def rule_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = zip(*(c.to_pylist() for c in batch.columns[2:]))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array([may_be_similar(a, m, b, n, percent) for a, m, b, n in rows], pa.bool_())],
                ["u", "v", "maybe"],
            )

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            linked = [
                similar(np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64), percent) for a,
                b in zip(batch.column(2), batch.column(3))
            ]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(linked, pa.bool_())], ["u", "v", "linked"])

    end = lambda x, y: classes.select(F.col("cid").alias(x), F.col("bits").alias(f"{y}_bits"), F.col("n").alias(f"{y}_n")).hint("merge")
    signed = pairs.select("u", "v").join(end("u", "a"), "u").join(end("v", "b"), "v").select("u", "v", "a_bits", "a_n", "b_bits", "b_n")
    ruled = materialise(signed.mapInArrow(rule_out, "u long, v long, maybe boolean"), "ruled")
    left = ruled.where("maybe")
    ends = left.select(F.col("u").alias("cid")).unionByName(left.select(F.col("v").alias("cid"))).distinct()
    sets = sets_of_classes(classes, ends, docs, id_col, text_col, k)
    a = sets.select(F.col("cid").alias("u"), F.col("members").alias("a")).hint("merge")
    b = sets.select(F.col("cid").alias("v"), F.col("members").alias("b")).hint("merge")
    decided = left.select("u", "v").join(a, "u").join(b, "v").select("u", "v", "a", "b").mapInArrow(decide, "u long, v long, linked boolean")
    return decided.unionByName(ruled.where("NOT maybe").select("u", "v", F.lit(False).alias("linked")))


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, percent: int = PERCENT, bound: int | None = None) -> DataFrame:
    """(id, n_shingles, component_id) for each row with an id: links at 100 * intersection >= percent * union."""
    spark = docs.sparkSession
    first = materialise(shingle_sets(docs, id_col, text_col, k), "shingle-sets")
    sets = first.where("kind = 0").select("doc", "n", "cid", "bits")
    top = first.where("kind = 1").groupBy(F.col("doc").alias("shingle")).agg(F.sum("cid").alias("n")).orderBy(F.desc("n"), "shingle").limit(ORDERED).toArrow()
    value, count = top.column(0).to_numpy().view(np.uint64), top.column(1).to_numpy()
    order = np.argsort(value)
    frequent = (value[order], count[order])
    classes = materialise(sets.where("n > 0").groupBy("cid").agg(F.min("doc").alias("doc"), F.first("n").alias("n"), F.first("bits").alias("bits")), "classes")
    if bound is None:
        bound = light_bound({r[0]: r[1] for r in classes.where(F.col("n") <= LIGHT_MOST).groupBy("n").count().collect()}, percent)
    rows = materialise(list_rows(docs, id_col, text_col, k, percent, bound, frequent), "lists")
    edges = materialise(list_edges(rows, percent), "list-edges")
    checked = materialise(
        check_pairs(
            edges.where(F.col("state") == HEAD).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct(), docs, classes,
            id_col, text_col, k, percent,
        ),
        "checked",
    )
    comp = components(edges.where(F.col("state") == LINK).select("u", "v").distinct().unionByName(checked.where("linked").select("u", "v")))
    owner = classes.select("cid", "doc").join(comp.select(F.col("node").alias("cid"), "component"), "cid", "left").withColumn("component", F.coalesce("component", "cid"))
    bundles = materialise(list_bundles(edges, comp), "bundles")
    if not bundles.isEmpty():
        found = scan_bundles(bundles, docs, classes, id_col, text_col, k, percent)
        wider = components(found).select(F.col("node").alias("component"), F.col("component").alias("wider"))
        owner = owner.join(wider, "component", "left").select("cid", "doc", F.coalesce("wider", "component").alias("component"))
    least = owner.groupBy("component").agg(F.min("doc").alias("component_id"))
    of_class = owner.join(least, "component").select("cid", "component_id")
    out = sets.drop("bits").join(of_class, "cid", "left")
    kind = docs.schema[id_col].dataType
    return out.select(
        F.col("doc").cast(kind).alias(id_col), F.col("n").alias("n_shingles"),
        F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc")).alias("component_id"),
    )


def list_bundles(edges: DataFrame, comp: DataFrame) -> DataFrame:
    """(bundle, x, n, component) of the lists that may still join components: lists of one largest component make up a bundle."""

    def named(df: DataFrame, x: str) -> DataFrame:
        return df.join(comp.select(F.col("node").alias(x), F.col("component").alias(f"{x}_c")), x, "left").withColumn(f"{x}_c", F.coalesce(f"{x}_c", x))

    listed = named(named(edges.where("scan").select("token", "u", "u_size", "v", "v_size"), "u"), "v")
    # Neighbours tie a list together, so a list that lies in two components has two neighbours that do.
    inside = listed.join(listed.where("u_c <> v_c").select("token").distinct(), "token", "left_semi")
    side = lambda x: inside.select("token", F.col(x).alias("x"), F.col(f"{x}_size").alias("n"), F.col(f"{x}_c").alias("component"))
    members = side("u").unionByName(side("v")).distinct()
    held = members.groupBy("token", "component").agg(F.count("*").alias("q"))
    largest = held.groupBy("token").agg(F.max(F.struct("q", (-F.xxhash64("component")).alias("h"), "component")).alias("most")).select("token", F.col("most.component").alias("bundle"))
    return members.join(largest, "token").select("bundle", "x", "n", "component").distinct()


def dealt(bundles: DataFrame, percent: int, block: int) -> DataFrame:
    """(bundle, band, part, base, probe, ...) for each row of bundles: the block that holds it, and those that it probes. A
    bundle of at most `block` shingles is one block; larger ones are dealt by size and hash, and a probe (a set outside the
    largest component) goes to every block of like sizes."""
    band = F.floor(F.log(F.greatest("n", F.lit(1)).cast("double")) / float(np.log(BAND)) + 1e-9).cast("int")
    rows = bundles.withColumn("band", band)
    sums = rows.groupBy("bundle", "band").agg(F.sum("n").alias("size"))
    large = sums.join(sums.groupBy("bundle").agg(F.sum("size").alias("all")).where(F.col("all") > block), "bundle").select(
        "bundle", F.col("band").alias("in_band"), F.ceil(F.col("size") / block).cast("int").alias("parts"),
    )
    # A row for each `block` shingles of the large bundles at most.
    split = rows.join(large.groupBy("bundle").agg(F.map_from_entries(F.collect_list(F.struct("in_band", "parts"))).alias("blocks")), "bundle", "left")
    probe = F.col("component") != F.col("bundle")
    reach = int(np.ceil(np.log(100 / percent) / np.log(BAND))) + 1
    place = lambda to, part, base: F.struct(to.cast("int").alias("to"), part.cast("int").alias("part"), F.lit(base).alias("base"))
    apart = F.col("blocks").isNotNull()
    own = F.when(apart, place(F.col("band"), F.pmod(F.xxhash64("x"), F.element_at("blocks", F.col("band"))), True)).otherwise(place(F.lit(-1), F.lit(0), True))
    blocks_of = lambda e: F.transform(F.sequence(F.lit(0), e["value"] - 1), lambda i: place(e["key"], i, False))
    others = F.flatten(F.transform(F.filter(F.map_entries("blocks"), lambda e: F.abs(e["key"] - F.col("band")) <= reach), blocks_of))
    others = F.filter(others, lambda o: (o["to"] != F.col("own.to")) | (o["part"] != F.col("own.part")))
    there = F.when(probe & apart, F.concat(F.array("own"), others)).otherwise(F.array("own"))
    return split.withColumn("own", own).withColumn("o", F.explode(there)).select(
        "bundle", F.col("o.to").alias("band"), F.col("o.part").alias("part"), F.col("o.base").alias("base"), probe.alias("probe"), "x", "n",
        "component",
    )


def scan_blocks(rows: DataFrame, payload: DataFrame, scan: type, percent: int, schema: str) -> DataFrame:
    """Deals rows with their payload (cid, load) to blocks: scan(bundle, base, percent) makes an index of each, whose probe()
    gets the base's own probes and then the others in lots, as they stream past."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, base, lot, size, index = None, [], [], 0, None

        def flush(end: bool) -> Iterator[pa.RecordBatch]:
            nonlocal index, lot, size
            if base and (end or lot):
                if index is None:
                    index = scan(now[0], base, percent)
                    yield from index.probe([r for r in base if r[2]])
                if lot:
                    yield from index.probe(lot)
            lot, size = [], 0

        for batch in batches:
            keys = list(zip(*(batch.column(i).to_pylist() for i in range(3))))
            fields = [batch.column(i).to_pylist() for i in range(3, 8)]
            load = batch.column(8)
            for i, key in enumerate(keys):
                if key != now:
                    yield from flush(True)
                    now, base, index = key, [], None
                is_base, is_probe, x, n, component = (f[i] for f in fields)
                row = (x, n, is_probe, component, load[i].as_buffer().to_pybytes())
                if is_base:
                    base.append(row)
                else:
                    lot.append(row)
                    size += n
                    if size > BLOCK:
                        yield from flush(False)
        yield from flush(True)

    loaded = rows.join(payload.select(F.col("cid").alias("x"), "load").hint("merge"), "x").select(
        "bundle", "band", "part", "base", "probe", "x", "n", "component", "load",
    )
    placed = loaded.repartition("bundle", "band", "part").sortWithinPartitions("bundle", "band", "part", F.desc("base"), "x")
    return placed.mapInArrow(run, schema)


class Signatures:
    """The signatures of a block, by width; says which sets may be similar to another one's of a different component."""

    def __init__(self, bundle: int, base: list[tuple], percent: int):
        self.bundle, self.percent = bundle, percent
        self.x, self.n, self.component = (np.array([r[i] for r in base], np.int64) for i in (0, 1, 3))
        width = np.array([len(r[4]) for r in base])
        self.groups = {}
        for w in np.unique(width).tolist():
            rows = np.flatnonzero(width == w)
            self.groups[w] = rows, np.frombuffer(b"".join(base[i][4] for i in rows.tolist()), np.uint64).reshape(rows.size, -1)
        self.folded = {w: bits[:, : w // 16] | bits[:, w // 16 :] for w, (_, bits) in self.groups.items() if w >= 16}

    def probe(self, rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        met, found = np.zeros(self.x.size, bool), []
        for x, n, _, component, load in rows:
            own = np.frombuffer(load, np.uint64)
            some = False
            # Sets of like size have signatures of the same width, or of half or double.
            for w, mine in ((len(load), own), (2 * len(load), own), (len(load) // 2, own[: own.size // 2] | own[own.size // 2 :] if own.size > 1 else None)):
                if w not in self.groups or mine is None:
                    continue
                at, bits = self.groups[w]
                bits = self.folded[w] if w > len(load) else bits
                m = self.n[at]
                most = np.minimum(n - np.bitwise_count(mine & ~bits).sum(1, dtype=np.int64), m - np.bitwise_count(bits & ~mine).sum(1, dtype=np.int64))
                hit = at[(most * (100 + self.percent) >= self.percent * (n + m)) & (self.component[at] != component)]
                met[hit] = True
                some |= hit.size > 0
            if some:
                found.append(x)
        ids = np.unique(np.concatenate([self.x[met], np.array(found, np.int64)]))
        if ids.size:
            yield pa.RecordBatch.from_arrays([pa.array(np.full(ids.size, self.bundle)), pa.array(ids)], ["bundle", "x"])


class Index:
    """An inverted index of the whole sets of a block; says which components its sets tie to those of probing sets."""

    def __init__(self, bundle: int, base: list[tuple], percent: int):
        self.bundle, self.percent = bundle, percent
        sets = [np.frombuffer(r[4], np.uint64) for r in base]
        self.x, self.n = (np.array([r[i] for r in base], np.int64) for i in (0, 1))
        self.names, self.component = np.unique(np.array([r[3] for r in base], np.int64), return_inverse=True)
        value, own = np.concatenate(sets), np.repeat(np.arange(len(sets), dtype=np.int32), self.n)
        order = np.argsort(value, kind="stable")
        self.value, self.own = value[order], own[order]
        self.place = {c: i for i, c in enumerate(self.names.tolist())}
        self.joined = Joined(len(self.place))

    def component_place(self, c: int) -> int:
        if c not in self.place:
            self.place[c] = len(self.place)
            self.joined.parent.append(self.place[c])
        return self.place[c]

    def probe(self, rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        links, roots = [], self.joined.roots()
        for _, n, _, c, load in rows:
            me = self.joined.root(self.component_place(c))
            if not (roots[self.component] != me).any():
                continue
            mine = np.frombuffer(load, np.uint64)
            lo, hi = np.searchsorted(self.value, mine), np.searchsorted(self.value, mine, "right")
            many = hi - lo
            at = np.repeat(lo - (np.cumsum(many) - many), many) + np.arange(many.sum())
            common = np.bincount(self.own[at], minlength=self.n.size)
            hits = np.unique(roots[self.component[common * (100 + self.percent) >= self.percent * (n + self.n)]])
            for other in hits[hits != me].tolist():
                links.append((c, other))
                self.joined.join(me, other)
            if (hits != me).any():
                roots = self.joined.roots()
        if links:
            known = {i: c for c, i in self.place.items()}
            yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in links], pa.int64()), pa.array([known[o] for _, o in links], pa.int64())], ["u", "v"])


def scan_bundles(bundles: DataFrame, docs: DataFrame, classes: DataFrame, id_col: str, text_col: str, k: int, percent: int) -> DataFrame:
    """(u, v): components that a similar pair of the bundles joins."""
    met = scan_blocks(dealt(bundles, percent, 8 * BLOCK), classes.select("cid", F.col("bits").alias("load")), Signatures, percent, "bundle long, x long")
    left = materialise(met.distinct(), "bundled")
    sets = sets_of_classes(classes, left.select(F.col("x").alias("cid")).distinct(), docs, id_col, text_col, k)
    return scan_blocks(
        dealt(bundles.join(left, ["bundle", "x"], "left_semi"), percent, BLOCK), sets.select("cid", F.col("members").alias("load")), Index, percent,
        "u long, v long",
    )


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, percent: int = PERCENT) -> DataFrame:
    """docs without the documents that are linked, directly or not, to one of a smaller id. Rows without an id stay."""
    grouped = jaccard_components(docs, id_col, text_col, k, percent)
    name = free_name(docs, "lost")
    lost = materialise(grouped.where(F.col("component_id") != F.col(id_col)).select(F.col(id_col).alias(name)).distinct(), "near-duplicates")
    return docs.join(lost.hint("merge"), F.col(id_col) == F.col(name), "left_anti")
