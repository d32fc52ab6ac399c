"""Operator 4: exact Jaccard join of n-gram sets, by prefix tokens and prefix trees.

A document's set is its distinct word n-grams, as 64-bit numbers. Two sets link if their Jaccard
similarity is at least ``percent`` / 100.

1. One pass over the texts gives each set's size, a 128-bit digest, and its tokens in a lower part
   of the number range (or, if more, as many of its smallest as a prefix needs); small sets give
   all their tokens, and are joined among themselves by those. Sets with equal
   digests are one class; one document stands for it.
2. Those tokens are counted over all documents. In the global order - counted tokens by rising
   count, then the others - a set's first ``size - ceil(similarity * size) + 1`` tokens are its
   prefix, and sets that link share a token of both prefixes. A token that only one set has links
   nothing, so most sets drop out here.
3. Sets that share prefix tokens, directly or through others, form blocks. Each block's sets are
   fetched once, with the global counts of its tokens; a task stores the sets in a prefix tree in
   the reverse of the global order, frequent tokens first (those without a count last, by number),
   and walks it for each set: the overlap of a shared path is worked out once for all sets below,
   and a subtree is left as soon as the tokens that remain cannot make up what is missing. Every
   link is given, with its overlap.
4. A block too large for a task is dealt to tiles. Tiles are joined within themselves; a set goes
   to another tile only if it shares a prefix token with a set there.
5. Components are those of all links. Links between equal sets are those of the members of a class.
   Where only components are asked for, a task joins the sets that it has linked as it goes: it leaves
   a subtree whose sets are all joined with the one that walks, and gives only the links that join
   two components, fewer than it has sets. Each link left out lies within a component given.

Defined cases: null and empty texts have the empty set and link with nothing; texts of fewer
words than ``n`` have one n-gram, the whole sequence; rows that share an id are rows of their own,
and a null id is never the smallest; an empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage_table
from .components import connected_components

#: Sets of up to so many shingles are joined with each other over all their tokens; larger ones, and
#: those that may link with them, over the counted part. Prefix tokens of the first kind are marked.
SMALL = 160
SMALL_MARK = 0x25A5A5A5A5A5A5A5
#: Shingles, and sets, that a task joins at once.
TILE_SHINGLES = 400_000
TILE_SETS = 2_000
#: Ids that are broadcast to fetch texts; beyond, a shuffled join.
BROADCAST_IDS = 1_000_000
WORDS_KEPT = 500_000

_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_STEP = np.uint64(0x9E3779B97F4A7C15)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


class _WordNumbers(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > WORDS_KEPT:
            self.clear()
        found = self[word] = xxhash.xxh64_intdigest(word)
        return found


_NUMBERS = _WordNumbers()


def shingles(text: str | None, n: int) -> np.ndarray:
    """The distinct n-grams of a text, as sorted numbers. (bytes.lower and split know ASCII only.)"""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    ids = np.fromiter(map(_NUMBERS.__getitem__, words), np.uint64, len(words))
    m = min(n, len(ids))
    total = np.full(len(ids) - m + 1, m, np.uint64)
    for i in range(m):
        total = _mix(total * _STEP + ids[i : len(ids) - m + 1 + i])
    return np.unique(total)


def digest(tokens: np.ndarray) -> tuple[int, int]:
    if not len(tokens):
        return 0, 0
    return int(_mix(tokens + _STEP).sum(dtype=np.uint64).view(np.int64)), int(np.bitwise_xor.reduce(_mix(tokens ^ _M1)).view(np.int64))


def counted_below(percent: int) -> int:
    """Tokens below this are counted: five thirds of a prefix's share of the 64-bit range (a
    quarter of it for 85 percent), half of it at most."""
    return min((1 << 64) * (100 - percent) * 5 // 300, (1 << 63) - 1)


def prefix_size(size: int, percent: int) -> int:
    return size - -(-percent * size // 100) + 1


def _lists(arrays: list[np.ndarray]) -> pa.ListArray:
    ends = np.concatenate([[0], np.cumsum([len(a) for a in arrays])]).astype(np.int32)
    return pa.ListArray.from_arrays(ends, pa.array(np.concatenate([np.empty(0, np.uint64), *arrays]).view(np.int64)))


def set_table(docs: DataFrame, n: int, percent: int, doc_id: str, text: str) -> DataFrame:
    """row, doc_id, size, counted (its tokens below the limit), d1, d2, and the tokens to count: of
    small sets all, of large ones those below the limit or, if more, enough for a prefix."""
    kind = docs.schema[doc_id].dataType.simpleString()
    limit = np.uint64(counted_below(percent))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, counted, d1, d2, small, large = [], [], [], [], [], []
            for t in batch.column(1).to_pylist():
                own = shingles(t, n)
                k = int(np.searchsorted(own, limit))
                sizes.append(len(own))
                counted.append(k)
                a, b = digest(own)
                d1.append(a)
                d2.append(b)
                small.append(own if len(own) <= SMALL else own[:0])
                large.append(own[: max(k, prefix_size(len(own), percent))] if 100 * len(own) > percent * SMALL else own[:0])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int32()), pa.array(counted, pa.int32()), pa.array(d1, pa.int64()), pa.array(d2, pa.int64()), _lists(small), _lists(large)],
                names=["doc_id", "size", "counted", "d1", "d2", "small", "large"],
            )

    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    shape = f"doc_id {kind}, size int, counted int, d1 bigint, d2 bigint, small array<bigint>, large array<bigint>"
    return own.mapInArrow(run, shape).withColumn("row", F.monotonically_increasing_id())


class Trie:
    """Sets of ranks in a prefix tree without single-child nodes, nodes in lists by number.

    Sets stand in lexicographic order, so each node holds those from ``lo`` to ``hi``.
    """

    def __init__(self, sets: list[np.ndarray]):
        self.sets = sets
        common = [0] * len(sets)  # with the set before
        for i in range(1, len(sets)):
            a, b = sets[i - 1], sets[i]
            m = min(len(a), len(b))
            differ = np.flatnonzero(a[:m] != b[:m])
            common[i] = int(differ[0]) if len(differ) else m
        self.lo, self.hi, self.path, self.most, self.least, self.last = [], [], [], [], [], []
        self.kids: list[list[int]] = []
        sizes = np.array([len(s) for s in sets])
        stack = [(0, len(sets), 0, -1)] if sets else []
        while stack:
            lo, hi, depth, parent = stack.pop()
            end = len(sets[lo]) if hi - lo == 1 else min(common[lo + 1 : hi])
            node = len(self.lo)
            self.lo.append(lo)
            self.hi.append(hi)
            path = sets[lo][depth:end].tolist()
            self.path.append(path)
            self.last.append(path[-1] if path else -1)
            self.most.append(int(sizes[lo:hi].max()))
            self.least.append(int(sizes[lo:hi].min()))
            self.kids.append([])
            if parent >= 0:
                self.kids[parent].append(node)
            if hi - lo > 1:
                cuts = [lo, *(i for i in range(lo + 1, hi) if common[i] == end), hi]
                stack += [(a, b, end, node) for a, b in zip(cuts, cuts[1:], strict=False)]

    def partners(self, own: list[int], percent: int, first: int = 0, joined: Callable[[int], bool] | None = None) -> Iterator[tuple[int, int]]:
        """Sets from place ``first`` on that link with ``own`` (sorted ranks), and the overlap; without
        those below nodes that are ``joined``."""
        size, mine = len(own), set(own)
        whole = 100 + percent
        stack = [(0, 0, 0)] if self.lo else []
        while stack:
            node, depth, overlap = stack.pop()
            lo, hi = self.lo[node], self.hi[node]
            most, least = self.most[node], self.least[node]
            if 100 * least * percent > 10000 * size or 100 * size * percent > 10000 * most or hi <= first:
                continue
            if joined is not None and joined(node):
                continue
            path = self.path[node]
            depth += len(path)
            overlap += len(mine.intersection(path))
            # what a set of ``most`` (for its own misses) or ``least`` (for mine) elements may miss
            if depth - overlap > most - -(-percent * (size + most) // whole):
                continue
            if path and bisect_right(own, self.last[node]) - overlap > size - -(-percent * (size + least) // whole):
                continue
            if self.kids[node]:
                stack += [(k, depth, overlap) for k in self.kids[node]]
            else:  # equal sets share a leaf
                for i in range(max(lo, first), hi):
                    if 100 * overlap >= percent * (size + len(self.sets[i]) - overlap):
                        yield i, overlap


class Joined:
    """Components of a tree's sets and of the sets that walk it, as links are found.

    ``whole`` marks the nodes whose sets are all of one component. A component never falls apart, so
    a mark stays; marks are brought up to date after some joins, and late ones only cost time.
    """

    JOINS = 64

    def __init__(self, trie: Trie, held: list[int], n: int):
        self.trie, self.held, self.top, self.news = trie, held, list(range(n)), 0
        self.whole = [not kids and hi - lo == 1 for kids, lo, hi in zip(trie.kids, trie.lo, trie.hi, strict=True)]

    def find(self, x: int) -> int:
        top = self.top
        while top[x] != x:
            top[x] = x = top[top[x]]
        return x

    def join(self, a: int, b: int) -> bool:
        """Whether a and b were of two components, which are one now."""
        a, b = self.find(a), self.find(b)
        self.top[max(a, b)] = min(a, b)
        self.news += a != b
        return a != b

    def mark(self) -> None:
        trie, find, held = self.trie, self.find, self.held
        for node in range(len(trie.lo) - 1, -1, -1):  # kids before their parents
            if not self.whole[node]:
                one = find(held[trie.lo[node]])
                if trie.kids[node]:
                    self.whole[node] = all(self.whole[k] and find(held[trie.lo[k]]) == one for k in trie.kids[node])
                else:
                    self.whole[node] = all(find(held[i]) == one for i in range(trie.lo[node], trie.hi[node]))
        self.news = 0

    def links(self, walkers: list[tuple[int, int]], ranked: list[np.ndarray], percent: int) -> Iterator[tuple[int, int, int]]:
        """(set, place, overlap) of the links that join two components."""
        for n, (i, first) in enumerate(walkers, 1):
            def joined(node: int, i: int = i) -> bool:
                return self.whole[node] and self.find(self.held[self.trie.lo[node]]) == self.find(i)

            for other, overlap in self.trie.partners(ranked[i].tolist(), percent, first, joined):
                if self.join(i, self.held[other]):
                    yield i, other, overlap
            if self.news >= self.JOINS or (self.news and not n & (n - 1)):
                self.mark()


def link_task(names: list[int], sets: list[np.ndarray], probes: list[bool], percent: int, known: tuple[np.ndarray, np.ndarray] | None = None, spanning: bool = False) -> list[tuple[int, int, int]]:
    """Every link (a, b, overlap): of each probe with each set that is none or, without any probe,
    of the sets with each other. ``known``: tokens and their counts over all sets (none: over these).
    ``spanning``: only links that join two components; their components are those of all links."""
    tokens, at, counts = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    if known is not None:
        counts = np.zeros(len(tokens), np.int64)
        counts[np.searchsorted(tokens, known[0])] = known[1]
    rank = np.empty(len(tokens), np.int32)
    rank[np.lexsort((tokens, -counts))] = np.arange(len(tokens))
    ends = np.cumsum([len(s) for s in sets])[:-1]
    ranked = [np.sort(r) for r in np.split(rank[at], ends)]
    held = sorted((i for i in range(len(sets)) if not probes[i]), key=lambda i: ranked[i].astype(">i4").tobytes())
    trie = Trie([ranked[i] for i in held])
    walkers = [(i, 0) for i in range(len(sets)) if probes[i]] or [(i, place + 1) for place, i in enumerate(held)]
    if spanning:
        return [(names[i], names[held[other]], overlap) for i, other, overlap in Joined(trie, held, len(sets)).links(walkers, ranked, percent)]
    return [(names[i], names[held[other]], overlap) for i, first in walkers for other, overlap in trie.partners(ranked[i].tolist(), percent, first)]


def join_task(names: list[int], sets: list[np.ndarray], roots: list[int], probes: list[bool], percent: int) -> list[tuple[int, int]]:
    """Links, without overlaps, of the sets with each other that concern a probe and lie between
    different ``roots``."""
    probe, root = dict(zip(names, probes, strict=True)), dict(zip(names, roots, strict=True))
    return [(a, b) for a, b, _ in link_task(names, sets, [False] * len(sets), percent) if (probe[a] or probe[b]) and root[a] != root[b]]


def _run_tasks(rows: DataFrame, percent: int, spanning: bool) -> DataFrame:
    """(block, r, t, cls, probe, ids, toks, often) to links (a, b, overlap), a below b: one task for
    each (block, r, t)."""

    def run(pdf):
        import pandas as pd

        sets = [np.frombuffer(b, np.uint64) for b in pdf["ids"]]
        if len(sets) > 1:
            known = tuple(np.concatenate([np.empty(0, np.int64), *pdf[c].dropna()]).astype(np.int64) for c in ("toks", "often"))
            links = link_task(pdf["cls"].tolist(), sets, pdf["probe"].tolist(), percent, (known[0].view(np.uint64), known[1]), spanning)
        else:
            links = []
        found = np.array(links, np.int64).reshape(-1, 3)
        return pd.DataFrame({"a": found[:, :2].min(1), "b": found[:, :2].max(1), "overlap": found[:, 2]})

    return rows.groupBy("block", "r", "t").applyInPandas(run, "a bigint, b bigint, overlap bigint")


def _parts(size: str):
    return F.greatest(F.ceil(F.sum(size) / TILE_SHINGLES), F.ceil(F.count(F.lit(1)) / TILE_SETS)).cast("int")


def class_links(blocks: DataFrame, own: DataFrame, percent: int, spanning: bool = False) -> DataFrame:
    """(block, cls, size, ids) and (cls, prefix, toks, often) to all links (a, b, overlap) or, if
    ``spanning``, to those that join two components in their task."""
    tile = F.pmod(F.xxhash64("cls"), F.col("tiles")).cast("int")
    sets = blocks.join(blocks.groupBy("block").agg(_parts("size").alias("tiles")), "block").withColumn("t", tile)
    sets = stage_table(sets.join(own.select("cls", "toks", "often"), "cls", "left"), "sets")
    data = ["ids", "toks", "often"]
    rows = sets.select("block", F.lit(0).alias("r"), "t", "cls", F.lit(False).alias("probe"), *data)
    large = sets.where(F.col("tiles") > 1)
    if not large.take(1):
        return _run_tasks(rows, percent, spanning)
    # a set visits the later tiles that hold one of its prefix tokens, in parts of a tile's size
    places = own.select("cls", F.explode("prefix").alias("tok")).join(large.select("block", "cls", "size", "t"), "cls")
    there = places.select("tok", F.col("t").alias("to")).distinct()
    visits = places.join(there, "tok").where(F.col("to") > F.col("t")).select("block", "cls", "size", F.col("to").alias("t")).distinct()
    visits = stage_table(visits, "visits")
    parts = visits.groupBy("block", "t").agg(_parts("size").alias("parts"))
    part = (F.pmod(F.xxhash64("cls", F.lit(1)), F.col("parts")) + 1).cast("int")
    visits = visits.join(parts, ["block", "t"]).select("block", part.alias("r"), "t", "cls")
    hosts = visits.select("block", "r", "t").distinct().join(large.select("block", "t", "cls", *data), ["block", "t"])
    guests = visits.join(large.select("cls", *data), "cls")
    for more, probe in ((hosts, False), (guests, True)):
        rows = rows.union(more.select("block", "r", "t", "cls", F.lit(probe).alias("probe"), *data))
    return _run_tasks(rows, percent, spanning)


def _counted(tokens: DataFrame) -> DataFrame:
    """(tok, all, ...) with the sets that hold the token, of either kind: those that no two sets of a kind share go."""
    counts = tokens.groupBy("tok").agg(F.count_if("all").alias("c_all"), F.count_if(~F.col("all")).alias("c_part")).where((F.col("c_all") > 1) | (F.col("c_part") > 1))
    return tokens.join(counts, "tok")


def candidate_blocks(table: DataFrame, classes: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """(node, root): classes that may link, and the block that holds them; (cls, prefix, toks, often):
    their prefix tokens, and their tokens with the classes that hold each, of all classes."""
    kinds = F.array(F.struct(F.lit(True).alias("all"), F.col("small").alias("t")), F.struct(F.lit(False).alias("all"), F.col("large").alias("t")))
    flat = table.select("row", F.inline(kinds)).select("row", "all", F.explode("t").alias("tok"))
    shared = stage_table(_counted(flat).select("tok", "row", "all"), "shared")
    # of each class one document stays, and its tokens are counted once
    shared = _counted(shared.join(classes.select("row", "cls", "size", "counted"), "row").drop("row"))
    small, part = F.col("all") & (F.col("c_all") > 1), ~F.col("all") & (F.col("c_part") > 1)
    low = (F.col("tok") >= 0) & (F.col("tok") < counted_below(percent))
    own = shared.groupBy("cls").agg(
        F.first("size").alias("size"), F.first("counted").alias("counted"),
        F.collect_list(F.when(small, F.struct(F.col("c_all").alias("c"), "tok"))).alias("first_all"),
        F.collect_list(F.when(part & low, F.struct(F.col("c_part").alias("c"), "tok"))).alias("first_part"),
        F.collect_list(F.when(part & ~low, F.col("tok"))).alias("later"),
        F.collect_list("tok").alias("toks"), F.collect_list(F.col("c_all") + F.col("c_part")).alias("often"),
    )
    prefix = F.col("size") - F.ceil(F.lit(percent) * F.col("size") / 100).cast("int") + 1

    def kept(first: str, counted: str):
        room = prefix - (F.col(counted) - F.size(first))
        return F.slice(F.transform(F.sort_array(first), lambda x: x["tok"]), F.lit(1), F.greatest(room, F.lit(0)))

    marked = F.transform(kept("first_all", "size"), lambda x: x.bitwiseXOR(F.lit(SMALL_MARK)))
    # tokens of the upper range belong to a prefix only if the counted ones do not fill it
    later = F.when(F.col("counted") < prefix, F.col("later")).otherwise(F.array().cast("array<bigint>"))
    own = stage_table(own.select("cls", F.concat(marked, kept("first_part", "counted"), later).alias("prefix"), "toks", "often"), "prefixes")
    tokens = own.select("cls", F.explode("prefix").alias("tok"))
    hubs = tokens.groupBy("tok").agg(F.min("cls").alias("hub"), F.count(F.lit(1)).alias("c")).where(F.col("c") > 1)
    return connected_components(tokens.join(hubs, "tok").select(F.col("cls").alias("a"), F.col("hub").alias("b"))), own


def jaccard_links(docs: DataFrame, n: int = 4, percent: int = 85, doc_id: str = "doc_id", text: str = "text", spanning: bool = False) -> tuple[DataFrame, DataFrame]:
    """All links: of every document doc_id, n_shingles, cls (the class of its set, null for the
    empty set) and representative (the smallest id of the class); of every two classes that link
    a, b and overlap, a below b. Documents of one class are links too, of overlap n_shingles.
    ``spanning``: of the links between classes only so many that their components stay the same; a
    group of classes that all link has as many links as classes then, not as pairs."""
    table = stage_table(set_table(docs, n, percent, doc_id, text), "shingles")
    narrow = table.where(F.col("size") > 0).groupBy("size", "d1", "d2").agg(F.min("doc_id").alias("low"), F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "row")).alias("one"), F.first("counted").alias("counted"))
    classes = stage_table(narrow.select("size", "d1", "d2", "low", "counted", F.col("one.row").alias("row")).withColumn("cls", F.monotonically_increasing_id()), "classes")
    blocks, own = candidate_blocks(table, classes, percent)
    blocks = stage_table(blocks, "blocks")
    wanted = stage_table(classes.join(blocks, F.col("cls") == F.col("node")).select("size", "d1", "d2", "low", "cls", F.col("root").alias("block")), "wanted")
    ids = wanted.select(F.col("low").alias("__low")).distinct()
    if wanted.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    texts = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    texts = texts.join(ids, F.col("doc_id").eqNullSafe(F.col("__low")), "left_semi")

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [shingles(t, n) for t in batch.column(0).to_pylist()]
            both = [digest(s) for s in found]
            yield pa.RecordBatch.from_arrays(
                [pa.array([len(s) for s in found], pa.int32()), pa.array([a for a, _ in both], pa.int64()), pa.array([b for _, b in both], pa.int64()), pa.array([s.tobytes() for s in found], pa.binary())],
                names=["size", "d1", "d2", "ids"],
            )

    fetched = texts.select("text").mapInArrow(sets, "size int, d1 bigint, d2 bigint, ids binary")
    fetched = fetched.join(wanted, ["size", "d1", "d2"]).select("block", "cls", "size", "ids").dropDuplicates(["block", "cls"])
    links = stage_table(class_links(stage_table(fetched, "fetched"), own, percent, spanning), "links")
    named = classes.select("size", "d1", "d2", "cls", F.col("low").alias("representative"))
    members = table.select("doc_id", "size", "d1", "d2").join(named, ["size", "d1", "d2"], "left")
    return members.select("doc_id", F.col("size").cast("long").alias("n_shingles"), "cls", "representative"), links


def link_counts(members: DataFrame, links: DataFrame) -> DataFrame:
    """doc_id, n_shingles, n_links of every document: its links with documents of its own class and
    of those that link with it."""
    copies = members.where(F.col("cls").isNotNull()).groupBy("cls").agg(F.count(F.lit(1)).alias("k"))
    both = links.select(F.col("a").alias("cls"), F.col("b").alias("other")).union(links.select("b", "a"))
    outer = both.join(copies.select(F.col("cls").alias("other"), "k"), "other").groupBy("cls").agg(F.sum("k").alias("outer"))
    counts = copies.join(outer, "cls", "left").select("cls", (F.col("k") - 1 + F.coalesce("outer", F.lit(0))).alias("n_links"))
    return members.join(counts, "cls", "left").select("doc_id", "n_shingles", F.coalesce("n_links", F.lit(0)).alias("n_links"))


def jaccard_components(docs: DataFrame, n: int = 4, percent: int = 85, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id of every document: the components of all links."""
    members, links = jaccard_links(docs, n, percent, doc_id, text, spanning=True)
    members = stage_table(members, "members")
    roots = connected_components(links.select("a", "b"))
    classes = members.where(F.col("cls").isNotNull()).groupBy("cls").agg(F.min("representative").alias("low"))
    joined = classes.join(roots, F.col("cls") == F.col("node"), "left").withColumn("root", F.coalesce("root", "cls"))
    low = joined.groupBy("root").agg(F.min("low").alias("component_id"))
    out = members.join(joined.join(low, "root").select("cls", "component_id"), "cls", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, doc_id: str = "doc_id", **options) -> DataFrame:
    """``docs`` with one document of each component: that of the smallest id; one row of rows
    that share the id. Documents with an empty set all stay."""
    found = jaccard_components(docs, doc_id=doc_id, **options)
    alone = found.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("__one")).distinct()
    return docs.join(alone, docs[doc_id].eqNullSafe(alone["__one"]), "left_semi").dropDuplicates([doc_id])
