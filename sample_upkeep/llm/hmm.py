"""Operator 10: language-model scoring with a hidden Markov model.

Word counts come from all training documents: each task counts its own words, the sums are
shuffled. The most frequent words (at most ``DICTIONARY``, a bound of what is broadcast) are
looked up in a dictionary; the others are joined by word.

Baum-Welch: each task runs the scaled forward and backward recursions over many documents side by
side and adds up its expected counts; their sums over all tasks give the next model. The start
comes from the co-occurrence of frequent words, which groups them into states. The first passes
learn the moves between states; in them the words beyond the first ``CLASSES`` share one symbol. They
end when the likelihood of the training text rises no more, at ``MOST_PASSES`` at the latest. The
last pass gathers the expected counts of every word of the training text: emissions are a table by
word and state that grows with the vocabulary, of which the dictionary's part is broadcast and the
rest is joined with the words of the documents. So each word has a probability of its own in each
state, as has the unknown word, and the model of one state is the smoothed unigram model. The scaled
forward recursion gives the exact likelihood of a whole document.

Defined cases: a null text is empty, which is one end token; without training documents the model
knows no word and gives any token probability 1; rows that repeat count and are scored each.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, stage_table

#: Most words in the broadcast dictionary.
DICTIONARY = 400_000
#: Words that are symbols of their own in the first passes; one more stands for all other words. In
#: the last pass, and in the scores, every word is one.
CLASSES = 65_000
STATES = 6
#: First passes at most, and the rise of the log10 likelihood of a token that counts as one.
MOST_PASSES = 3
TOLERANCE = 0.002
#: Frequent words whose co-occurrence gives the start.
ANCHORS = 300
#: Tokens that each word gets beside its counts, over all states: those of the base score.
PRIOR = 0.5
#: Tokens that a task holds at once.
HELD = 1_000_000
#: Distinct words that a task counts before it hands the counts on.
COUNTED = 1_000_000
#: The end token: no word holds a line break.
END = b"\n"


def tokens(text: str | None) -> list[bytes]:
    """Words, A-Z lower-cased, and the end token. (bytes.lower and bytes.split know ASCII only.)"""
    found = (text or "").encode("utf-8", "surrogatepass").lower().split()
    found.append(END)
    return found


def word_counts(train: DataFrame) -> DataFrame:
    """(text) to (word, c) over all rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter[bytes] = Counter()

        def out() -> Iterator[pa.RecordBatch]:
            names, sums = list(counts), list(counts.values())
            for i in range(0, len(names), 100_000):
                yield pa.RecordBatch.from_pydict({"word": pa.array(names[i : i + 100_000], pa.binary()).cast(pa.string()), "c": pa.array(sums[i : i + 100_000], pa.int64())})
            counts.clear()

        for batch in batches:
            for text in batch.column(0).to_pylist():
                counts.update(tokens(text))
                if len(counts) > COUNTED:
                    yield from out()
        yield from out()

    return train.mapInArrow(run, "word string, c bigint").groupBy("word").agg(F.sum("c").alias("c"))


class Vocabulary:
    """The dictionary and the totals. ``index`` gives a word's place, by falling count."""

    def __init__(self, words: list[bytes], counts: np.ndarray, n: int, v: int, classes: int):
        self.index = {w: i for i, w in enumerate(words)}
        self.n, self.v = n, v
        self.classes = min(classes, len(words))
        self.logs = np.log10(counts + 0.5)
        whole = n + 0.5 * (v + 1)
        #: The mass of words that share the last symbol, the unknown one included.
        rest = n - counts[: self.classes].sum() + 0.5 * (v + 1 - self.classes)
        self.shares = np.append(counts[: self.classes] + 0.5, rest) / whole
        self.log_whole = np.log10(whole)


def make_vocabulary(counts: DataFrame, dictionary: int, classes: int) -> tuple[Vocabulary, int]:
    """The vocabulary, and the least count of its words (the others are joined by word)."""
    # one row for each count that occurs: at most about the square root of twice the tokens
    sizes = sorted(((r[0], r[1]) for r in counts.groupBy("c").agg(F.count(F.lit(1))).toLocalIterator()), reverse=True)
    n, v = sum(c * k for c, k in sizes), sum(k for _, k in sizes)
    least, room = (sizes[0][0] + 1 if sizes else 1), dictionary
    for c, k in sizes:
        room -= k
        if room < 0:
            break
        least = c
    got = counts.where(F.col("c") >= least).toArrow()  # at most ``dictionary`` rows
    words, c = got.column("word").to_pylist(), got.column("c").to_numpy()
    order = sorted(range(len(words)), key=lambda i: (-c[i], words[i]))
    return Vocabulary([words[i].encode() for i in order], c[order].astype(float), n, v, classes), least


def encode_documents(docs: DataFrame, vocabulary, doc_id: str, text: str, folds: int, fold: int) -> DataFrame:
    """One row for each document: its words' places in the dictionary (its size for others), the base
    score's share of them, and the other words in their order."""
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = vocabulary.value
        get, none = own.index.get, len(own.index)
        logs = np.append(own.logs, 0.0)
        for batch in batches:
            rows = []
            for t in batch.column(1).to_pylist():
                found = tokens(t)
                at = np.fromiter(map(get, found, repeat(none)), np.uint32, len(found))
                rare = np.flatnonzero(at == none)
                rows.append((at.tobytes(), len(found), len(found) - len(rare), float(logs[at].sum()), [found[i].decode() for i in rare.tolist()]))
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            kinds = (pa.binary(), pa.int64(), pa.int64(), pa.float64(), pa.list_(pa.string()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=["doc_id", "held_out", "ids", "n_tokens", "n_found", "gain", "rare"])

    own = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    own = own.withColumn("held_out", crc_mod("doc_id", folds) == fold)
    shape = f"doc_id {kind}, held_out boolean, ids binary, n_tokens bigint, n_found bigint, gain double, rare array<string>"
    return own.mapInArrow(run, shape).withColumn("row", F.monotonically_increasing_id())


class Model:
    """start (K), move (K x K), emit (C x K): shares, not logarithms."""

    def __init__(self, start: np.ndarray, move: np.ndarray, emit: np.ndarray):
        self.start, self.move, self.emit = start, move, emit


class Packed:
    """Documents side by side: longest first, symbols in time order, so that each step of the
    recursions works on the documents that are still running."""

    def __init__(self, docs: list[np.ndarray]):
        lengths = np.array([len(d) for d in docs])
        self.order = np.argsort(-lengths, kind="stable")
        longest = lengths[self.order]
        steps = int(longest[0]) if len(docs) else 0
        self.active = np.searchsorted(-longest, -np.arange(1, steps + 1), side="right")
        self.offset = np.concatenate(([0], np.cumsum(self.active)))
        self.ids = self.packed(docs)

    def packed(self, docs: list[np.ndarray]) -> np.ndarray:
        """One number for each token, in the order of the recursions."""
        out = np.empty(int(self.offset[-1]), np.int64)
        for rank, k in enumerate(self.order.tolist()):
            out[self.offset[: len(docs[k])] + rank] = docs[k]
        return out

    def forward(self, model: Model, keep: bool) -> tuple[np.ndarray, np.ndarray | None, np.ndarray | None]:
        """log10 likelihood of each document (in the given order); scaled alphas and scales if kept."""
        emit, move = model.emit, model.move
        total = np.zeros(len(self.order))
        alphas = np.empty((len(self.ids), len(model.start)), np.float32) if keep else None
        scales = np.empty(len(self.ids)) if keep else None
        alpha = None
        pending = np.ones(len(self.order))
        for t, n in enumerate(self.active.tolist()):
            a, b = self.offset[t], self.offset[t + 1]
            alpha = emit[self.ids[a:b]] * (model.start if alpha is None else alpha[:n] @ move)
            scale = alpha.sum(1)
            alpha /= scale[:, None]
            pending[:n] *= scale  # logarithms are taken in groups of steps, before a product gets too small
            if keep:
                alphas[a:b], scales[a:b] = alpha, scale
            if t % 16 == 15:
                total += np.log10(pending)
                pending[:] = 1.0
        total += np.log10(pending)
        out = np.empty(len(total))
        out[self.order] = total
        return out, alphas, scales

    def expected(self, model: Model) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
        """Expected counts of starts and moves, the states of each token (in the order of the
        recursions), and the log10 likelihood of all documents."""
        likelihood, gammas, scales = self.forward(model, True)
        k = len(model.start)
        moves = np.zeros((k, k))
        beta = np.ones((0, k))
        for t in range(len(self.active) - 1, -1, -1):
            a, b = self.offset[t], self.offset[t + 1]
            n = b - a
            if len(beta) < n:  # documents that end here
                beta = np.concatenate([beta, np.ones((n - len(beta), k))])
            gammas[a:b] *= beta
            if t:
                ahead = model.emit[self.ids[a:b]] * beta / scales[a:b, None]
                back = self.offset[t - 1]
                moves += gammas[back : back + n].T @ ahead
                beta = ahead @ model.move.T
        return gammas[: len(self.order)].sum(0, dtype=float), moves * model.move, gammas, float(likelihood.sum())


def emissions(ids: np.ndarray, gammas: np.ndarray, size: int) -> np.ndarray:
    return np.stack([np.bincount(ids, gammas[:, i], size) for i in range(gammas.shape[1])], axis=1)


def _held(batches: Iterator[pa.RecordBatch], other: str) -> Iterator[tuple[list[np.ndarray], list]]:
    """Documents in groups of about ``HELD`` tokens, with another column's values."""
    docs: list[np.ndarray] = []
    rows: list = []
    size = 0
    for batch in batches:
        for raw, row in zip(batch.column("ids").to_pylist(), batch.column(other).to_pylist(), strict=True):
            docs.append(np.frombuffer(raw, np.uint32))
            rows.append(row)
            size += len(docs[-1])
            if size >= HELD:
                yield docs, rows
                docs, rows, size = [], [], 0
    if docs:
        yield docs, rows


def expected_counts(train: DataFrame, shared, classes: int, k: int) -> tuple[dict[int, np.ndarray], float]:
    """Expected counts summed over all tasks, by symbol; -1: starts; -2 - i: moves from state i; and
    the log10 likelihood of the training text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        total = None
        for docs, _ in _held(batches, "row"):
            packed = Packed([np.minimum(d, classes) for d in docs])
            starts, moves, gammas, likelihood = packed.expected(model)
            found = starts, moves, emissions(packed.ids, gammas, classes + 1), np.array([likelihood])
            total = found if total is None else tuple(x + y for x, y in zip(total, found, strict=True))
        if total is None:
            return
        used = np.flatnonzero(total[2].any(1))
        names = np.concatenate([used, [-1], -2 - np.arange(k), [-2 - k]])
        values = np.concatenate([total[2][used], total[0][None], total[1], np.full((1, k), total[3][0] / k)])
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), *(pa.array(values[:, i].copy()) for i in range(k))], names=["symbol", *(f"s{i}" for i in range(k))])

    columns = [f"s{i}" for i in range(k)]
    sums = train.select("ids", "row").mapInArrow(run, "symbol int, " + ", ".join(f"{c} double" for c in columns))
    got = sums.groupBy("symbol").agg(*[F.sum(c).alias(c) for c in columns]).toArrow()  # one row for each symbol
    values = np.stack([got.column(c).to_numpy() for c in columns], axis=1) if got.num_rows else np.empty((0, k))
    counts = dict(zip(got.column("symbol").to_pylist(), values, strict=True))
    return counts, float(counts.pop(-2 - k, np.zeros(1)).sum())


def word_emissions(train: DataFrame, shared, classes: int, size: int, k: int) -> DataFrame:
    """(place, word, n, s0, s1, ...): the expected counts of each word by state, written; ``place`` is
    null for words that the dictionary of ``size`` words lacks, which have n, their count."""

    def batch(places: np.ndarray | None, words: list[str] | None, ns: np.ndarray, values: np.ndarray) -> pa.RecordBatch:
        names = [pa.array(places, pa.int32()) if places is not None else pa.nulls(len(ns), pa.int32()), pa.array(words, pa.string()) if words is not None else pa.nulls(len(ns), pa.string())]
        return pa.RecordBatch.from_arrays([*names, pa.array(ns, pa.int64()), *(pa.array(values[:, i].astype(np.float32)) for i in range(k))], names=["place", "word", "n", *(f"s{i}" for i in range(k))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        known = np.zeros((size, k))
        for docs, rare in _held(batches, "rare"):
            words = [w for own in rare for w in own]
            packed = Packed([np.minimum(d, classes) for d in docs])
            gammas = packed.expected(model)[2]
            at, mark = _numbered(docs, size)
            place, mark = packed.packed(at), packed.packed(mark)
            own = place < size
            known += emissions(place[own], gammas[own], size)
            if words:  # each group's own words: summed up here by word
                kinds = pa.array(words, pa.string()).dictionary_encode()
                codes = kinds.indices.to_numpy()[mark[~own]]
                m = len(kinds.dictionary)
                sums = emissions(codes, gammas[~own], m)
                ns = np.bincount(codes, minlength=m)
                for i in range(0, m, 100_000):
                    yield batch(None, kinds.dictionary.slice(i, 100_000), ns[i : i + 100_000], sums[i : i + 100_000])
        used = np.flatnonzero(known.any(1))
        for i in range(0, len(used), 100_000):
            part = used[i : i + 100_000]
            yield batch(part, None, np.zeros(len(part), np.int64), known[part])

    columns = [f"s{i}" for i in range(k)]
    sums = train.select("ids", "rare").mapInArrow(run, "place int, word string, n bigint, " + ", ".join(f"{c} float" for c in columns))
    return stage_table(sums.groupBy("place", "word").agg(F.sum("n").alias("n"), *[F.sum(c).alias(c) for c in columns]), "emissions")


def _numbered(docs: list[np.ndarray], size: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Places, and for words that the dictionary lacks their running number over all documents."""
    marks, at = [], 0
    for d in docs:
        rare = d == size
        n = int(rare.sum())
        mark = np.full(len(d), -1, np.int64)
        mark[rare] = np.arange(at, at + n)
        marks.append(mark)
        at += n
    return docs, marks


def co_occurrence(train: DataFrame, m: int) -> tuple[np.ndarray, int]:
    """How many documents hold both of two of the ``m`` most frequent symbols; all documents. A task
    gives ``m`` rows, each a line of its table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        both, n = np.zeros((m, m)), 0
        for batch in batches:
            seen = np.zeros((batch.num_rows, m), np.float32)
            for r, raw in enumerate(batch.column(0).to_pylist()):
                ids = np.frombuffer(raw, np.uint32)
                seen[r, ids[ids < m]] = 1
            both += seen.T @ seen
            n += batch.num_rows
        values = pa.ListArray.from_arrays(np.arange(0, m * m + 1, m, dtype=np.int32), pa.array(both.ravel()))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(m), pa.int32()), pa.array(np.full(m, n), pa.int64()), values], names=["i", "n", "v"])

    def add(table: pa.Table) -> pa.Table:
        v = table.column("v").combine_chunks().flatten().to_numpy().reshape(-1, m).sum(0)
        return pa.table({"i": pa.array([table.column("i")[0].as_py()], pa.int32()), "n": pa.array([sum(table.column("n").to_pylist())], pa.int64()), "v": pa.array([v.tolist()], pa.list_(pa.float64()))})

    shape = "i int, n bigint, v array<double>"
    out, n = np.zeros((m, m)), 0
    for r in train.select("ids").mapInArrow(run, shape).groupBy("i").applyInArrow(add, shape).collect():  # m rows
        out[r.i], n = r.v, r.n
    return out, n


def start_model(vocabulary: Vocabulary, both: np.ndarray, n: int, k: int) -> Model:
    """Group the frequent words by what they occur with, and lean each state to one group."""
    lean = np.ones((len(vocabulary.shares), k))
    m = len(both)
    if m >= k and n:
        alone = np.maximum(np.diag(both), 1)
        links = np.log((both * n + 1) / (np.outer(alone, alone) + 1)).clip(-3, 3)
        usual = alone < 0.9 * n  # words of nearly all documents tell nothing
        values, vectors = np.linalg.eigh(links * np.outer(usual, usual))
        top = np.argsort(-np.abs(values))[:k]
        points = vectors[:, top] * np.sqrt(np.abs(values[top]))
        centres = [int(np.argmax((points**2).sum(1)))]
        while len(centres) < k:  # the farthest point comes next
            gap = np.min([((points - points[c]) ** 2).sum(1) for c in centres], axis=0)
            centres.append(int(np.argmax(np.where(usual, gap, -1))))
        where = points[centres]
        for _ in range(20):
            group = np.argmin(((points[:, None] - where[None]) ** 2).sum(2), axis=1)
            where = np.stack([points[(group == g) & usual].mean(0) if ((group == g) & usual).any() else where[g] for g in range(k)])
        for i in np.flatnonzero(usual).tolist():
            lean[i] = 0.5
            lean[i, group[i]] = 4.0
    emit = vocabulary.shares[:, None] * lean
    move = np.full((k, k), 0.05 / max(1, k - 1)) + np.eye(k) * (0.95 - 0.05 / max(1, k - 1)) if k > 1 else np.ones((1, 1))
    return Model(np.full(k, 1 / k), move, emit / emit.sum(0))


def next_model(vocabulary: Vocabulary, counts: dict[int, np.ndarray], k: int) -> Model:
    """The model of expected counts. Each word gets ``PRIOR`` tokens more, dealt to the states by
    their shares, so a word is no likelier in one state than another until it is seen there."""
    emits = np.zeros((len(vocabulary.shares), k))
    for symbol, value in counts.items():
        if symbol >= 0:
            emits[symbol] = value
    shares = emits.sum(0) / max(emits.sum(), 1e-300)
    words = np.ones(len(emits))
    words[-1] = vocabulary.v + 1 - vocabulary.classes  # those of the last symbol
    emits = emits + PRIOR * words[:, None] * np.maximum(shares, 1e-9)
    start = counts.get(-1, np.zeros(k)) + 1
    move = np.stack([counts.get(-2 - i, np.zeros(k)) for i in range(k)]) + 1
    return Model(start / start.sum(), move / move.sum(1, keepdims=True), emits / emits.sum(0))


def fit(train: DataFrame, vocabulary: Vocabulary, states: int, passes: int) -> Model:
    """The first passes: until the likelihood of a token rises by less than TOLERANCE."""
    context = train.sparkSession.sparkContext
    anchors = min(ANCHORS, vocabulary.classes)
    both, n = co_occurrence(train, anchors) if anchors else (np.zeros((0, 0)), 0)
    model, last = start_model(vocabulary, both, n, states), None
    for _ in range(passes):
        counts, likelihood = expected_counts(train, context.broadcast(model), vocabulary.classes, states)
        model = next_model(vocabulary, counts, states)
        if last is not None and likelihood - last < TOLERANCE * max(vocabulary.n, 1):
            break
        last = likelihood
    return model


def score_documents(docs: DataFrame, folds: int = 5, fold: int = 1, states: int = STATES, passes: int = MOST_PASSES, doc_id: str = "doc_id", text: str = "text", dictionary: int = DICTIONARY, classes: int = CLASSES) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every document."""
    context = docs.sparkSession.sparkContext
    train_texts = docs.where(crc_mod(doc_id, folds) != fold).select(F.col(text).cast("string").alias("text"))
    counts = stage_table(word_counts(train_texts), "words")
    vocabulary, _ = make_vocabulary(counts, dictionary, classes)
    size, k = len(vocabulary.index), states
    coded = stage_table(encode_documents(docs, context.broadcast(vocabulary), doc_id, text, folds, fold), "coded")
    train = coded.where(~F.col("held_out"))
    model = fit(train, vocabulary, states, passes)
    table = word_emissions(train, context.broadcast(model), vocabulary.classes, size, k)
    columns = [f"s{i}" for i in range(k)]
    sums = table.agg(*[F.sum(c) for c in columns]).first()  # one row
    mass = np.array([x or 0.0 for x in sums])
    prior = PRIOR * (mass / mass.sum() if mass.sum() else np.full(k, 1 / k))
    whole = mass + prior * (vocabulary.v + 1)
    got = table.where("place IS NOT NULL").select("place", *columns).toArrow()  # at most ``dictionary`` rows
    known = np.zeros((size + 1, k))  # the last one: the unknown word
    if got.num_rows:
        known[got.column("place").to_numpy()] = np.stack([got.column(c).to_numpy() for c in columns], axis=1)
    shared = context.broadcast(Model(model.start, model.move, (known + prior) / whole))
    rare = table.where("place IS NULL").select("word", "n", *[((F.col(c) + F.lit(float(p))) / F.lit(float(w))).alias(c) for c, p, w in zip(columns, prior, whole, strict=True)])
    words = coded.select("row", F.posexplode("rare").alias("j", "word")).join(rare, "word", "left")
    filled = [F.coalesce(F.col("n"), F.lit(0)).alias("n"), *[F.coalesce(F.col(c), F.lit(float(p / w))).alias(c) for c, p, w in zip(columns, prior, whole, strict=True)]]
    by_row = words.select("row", "j", *filled).groupBy("row").agg(F.sort_array(F.collect_list(F.struct("j", "n", *columns))).alias("found"))
    joined = coded.drop("rare").join(by_row, "row", "left")
    kind = coded.schema["doc_id"].dataType.simpleString()
    log_whole, train_tokens = float(vocabulary.log_whole), vocabulary.n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            docs = [np.frombuffer(raw, np.uint32) for raw in batch.column("ids").to_pylist()]
            found = batch.column("found").flatten()
            ends = np.cumsum([int((d == size).sum()) for d in docs]).astype(np.int64)
            ns = found.field("n").to_numpy()
            more = np.stack([found.field(c).to_numpy() for c in columns], axis=1) if len(found) else np.empty((0, k))
            n_rare, logs = (np.diff(np.concatenate(([0.0], np.concatenate(([0.0], np.cumsum(x)))[ends]))) for x in (ns > 0, np.log10(ns + 0.5)))
            scores = np.empty(len(docs))
            at = 0
            while at < len(docs):  # groups of about HELD tokens
                stop, held = at, 0
                while stop < len(docs) and (stop == at or held < HELD):
                    held += len(docs[stop])
                    stop += 1
                low, high = (ends[at - 1] if at else 0), ends[stop - 1]
                some = docs[at:stop]
                marks = _numbered(some, size)[1]
                ids = [np.where(m >= 0, m + size + 1, d) for d, m in zip(some, marks, strict=True)]
                scores[at:stop] = Packed(ids).forward(Model(own.start, own.move, np.concatenate([own.emit, more[low:high]])), False)[0]
                at = stop
            n_tokens = batch.column("n_tokens").to_numpy()
            base = batch.column("gain").to_numpy() + logs - n_tokens * log_whole
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id"), batch.column("held_out"), batch.column("n_tokens"), pa.array(batch.column("n_found").to_numpy() + n_rare.astype(np.int64)),
                pa.array(np.full(len(docs), train_tokens), pa.int64()), pa.array(base), pa.array(scores),
            ], names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return joined.mapInArrow(run, f"doc_id {kind}, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double")
