"""Brown class-based bigram language model with exchange clustering.

P(word | previous word) = P(class | class of the previous word) * P(word | class).  Words move
between classes one at a time, each to the class that raises the class-bigram likelihood most
(exchange).  Counts cover all training tokens:

* the commonest words (``EXCHANGE_WORDS``) are clustered by exchange, sweep after sweep;
* every other word seen twice or more makes one exchange move against those classes, by the counts of
  its neighbours' classes;
* words seen once or never share open classes named by the word's first two bytes.  Each word seen
  once gives up ``DISCOUNT`` of its count to the class's one unknown word, for which all words never
  seen stand.

So after any word the probabilities of all known words and of the unknown one of each open class sum
to 1, and a text's score is the log probability of the text with its unknown words in that place.

The commonest words, ``CORE_WORDS`` at most, are sent to the tasks with their classes and counts; all
others stay in a table that is joined.  Where that line is drawn decides how a word is looked up and
nothing else.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .wordblocks import text_slices, words_of
from .workspace import batches_of, removed, set_aside, written

EXCHANGE_WORDS = 1024
CORE_WORDS = 1 << 19
CLASSES = 48
OPEN_CLASSES = 32
SWEEPS = 12
#: Texts that one batch of a task holds.
ROWS_AT_ONCE = 4096
FLOOR = 0.1
DISCOUNT = 0.5
TRANSITION_FLOOR = 5.0
#: More than there are classes, or classes on either side of a word.
KEYS = 128
#: Stands for the end of a text; no word hash of the corpora at hand equals it.
END = np.uint64(0x9D5C_1B2E_7F30_A641)


@dataclass
class Tokens:
    """Tokens of a slice: word hashes with an end after each text, and the open class of each."""

    first_row: int
    hashes: np.ndarray
    open_class: np.ndarray
    bounds: np.ndarray


def tokens_of(column: pa.Array):
    for piece in text_slices(column):
        words = words_of(piece)
        second = np.minimum(words.starts + 1, np.maximum(words.ends - 1, 0))
        lead = words.lowered[words.starts].astype(np.int64) * 257 + words.lowered[second] if len(words.starts) else np.zeros(0, np.int64)
        hashes = np.insert(words.hashes, words.first[1:], END)
        opened = np.insert((lead * 0x9E3779B1 >> 7) % OPEN_CLASSES, words.first[1:], 0)
        yield Tokens(piece.first, hashes, opened, words.first + np.arange(len(words.first)))


def _pairs(keys: np.ndarray, *names: str) -> pa.RecordBatch:
    values, counts = np.unique(keys, return_counts=True)
    return pa.RecordBatch.from_arrays([pa.array(values.astype(np.int64)), pa.array(counts)], names=list(names))


def _held_pairs(words: list[np.ndarray], keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (word, small key) and how often each occurs."""
    values, at = np.unique(np.concatenate([np.zeros(0, np.int64), *words]), return_inverse=True)
    found, counts = np.unique(at * KEYS + np.concatenate([np.zeros(0, np.int64), *keys]), return_counts=True)
    return values[found // KEYS], found % KEYS, counts


def _count_words(batches):
    for batch in batches:
        parts, opened = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for t in tokens_of(batch.column(0)):
            parts.append(t.hashes)
            opened.append(t.open_class)
        hashes = np.concatenate(parts)
        values, where, counts = np.unique(hashes, return_index=True, return_counts=True)
        yield pa.RecordBatch.from_arrays([pa.array(values.view(np.int64)), pa.array(np.concatenate(opened)[where]), pa.array(counts)], names=["word", "opened", "c"])


class Words:
    """Places of words in a sorted array of their hashes; a directory by the leading bits of the hash
    leads to within a few places."""

    def __init__(self, hashes: np.ndarray):
        self.hashes = hashes
        self.shift = np.uint64(64 - max(1, int(len(hashes)).bit_length()))
        lead = (hashes >> self.shift).astype(np.int64)
        self.begin = np.searchsorted(lead, np.arange((1 << (64 - int(self.shift))) + 1)).astype(np.int32)

    def places(self, found: np.ndarray) -> np.ndarray:
        """The place of each hash, -1 for others."""
        out = np.full(len(found), -1, dtype=np.int64)
        if not len(self.hashes):
            return out
        lead = (found >> self.shift).astype(np.int64)
        at, stop = self.begin[lead].astype(np.int64), self.begin[lead + 1]
        open_ = np.flatnonzero(at < stop)
        while len(open_):
            here = at[open_]
            same = self.hashes[here] == found[open_]
            out[open_[same]] = here[same]
            at[open_] += 1
            open_ = open_[~same]
            open_ = open_[at[open_] < stop[open_]]
        return out


@dataclass
class Core:
    """Core words, their counts and classes (by place)."""

    words: Words
    counts: np.ndarray
    classes: np.ndarray

    def classes_of(self, t: Tokens) -> tuple[np.ndarray, np.ndarray]:
        """(place or -1, class) of each token; class 0 is the end's, open classes come last."""
        at = self.words.places(t.hashes)
        return at, np.where(at >= 0, self.classes[at] if len(self.classes) else 0, CLASSES + 1 + t.open_class)


def _before(values: np.ndarray, bounds: np.ndarray, start: int) -> np.ndarray:
    """The value before each token; ``start`` before the first one of a text."""
    out = np.concatenate([[start], values[:-1]])
    out[bounds[:-1]] = start
    return out


def _count_pairs(sent, sent_rank):
    """Pairs of exchange words, as left * n + right."""

    def run(batches):
        words, rank = sent.value, sent_rank.value
        n = int(rank.max()) + 1
        start = int(rank[words.places(np.array([END]))[0]])
        counts = np.zeros(n * n, dtype=np.int64)
        for batch in batches:
            for t in tokens_of(batch.column(0)):
                at = words.places(t.hashes)
                right = np.where(at >= 0, rank[at], -1).astype(np.int64)
                left = _before(right, t.bounds, start)
                held = (left >= 0) & (right >= 0)
                counts += np.bincount(left[held] * n + right[held], minlength=n * n)
        used = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(counts[used])], names=["key", "c"])

    return run


def _count_sides(sent, sent_classes, outside: bool):
    """For words outside the exchange (of class -1 so far): (word, side and class of the neighbour).
    Words outside the core count only if asked for."""

    def run(batches):
        core, classes = sent.value, sent_classes.value
        for batch in batches:
            words, keys = [], []
            for t in tokens_of(batch.column(0)):
                at = core.places(t.hashes)
                cls = np.where(at >= 0, classes[at], -1).astype(np.int64)
                asked = (cls < 0) & (outside | (at >= 0))
                for side, other in ((0, _before(cls, t.bounds, 0)), (1, np.append(cls[1:], -1))):
                    held = asked & (other >= 0)
                    words.append(t.hashes[held].view(np.int64))
                    keys.append(side * (CLASSES + 1) + other[held])
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in _held_pairs(words, keys)], names=["word", "key", "c"])

    return run


def _best_class(sent):
    """(word, class) of largest gain, the first of equals, from lists of keys and their counts."""

    def run(batches):
        gains = sent.value
        for batch in batches:
            keys, counts = batch.column(1), batch.column(2)
            sides = np.zeros((batch.num_rows, len(gains)))
            sides[np.repeat(np.arange(batch.num_rows), np.diff(keys.offsets.to_numpy())), keys.flatten().to_numpy()] = counts.flatten().to_numpy()
            best = np.argmax(np.round(sides @ gains, 6)[:, 1:], axis=1) + 1
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(best)], names=["word", "best"])

    return run


def _count_moves(sent):
    """(kind, left, right, c): neighbours, each a class or, by the kind's bits 1 and 2, a word whose
    class only the table has."""

    def run(batches):
        core = sent.value
        n = CLASSES + 1 + OPEN_CLASSES
        for batch in batches:
            counts = np.zeros(n * n, dtype=np.int64)
            words, keys, both = ([], []), ([], []), ([], [])
            for t in tokens_of(batch.column(0)):
                at, cls = core.classes_of(t)
                far = at < 0
                right = np.where(far, t.hashes.view(np.int64), cls)
                left, left_far = _before(right, t.bounds, 0), _before(far, t.bounds, False)
                near = ~far & ~left_far
                counts += np.bincount(left[near] * n + right[near], minlength=n * n)
                for i, held, word, key in ((0, left_far & ~far, left, right), (1, far & ~left_far, right, left)):
                    words[i].append(word[held])
                    keys[i].append(key[held])
                both[0].append(left[far & left_far])
                both[1].append(right[far & left_far])
            used = np.flatnonzero(counts)
            (lw, rk, lc), (rw, lk, rc) = (_held_pairs(words[i], keys[i]) for i in (0, 1))
            ends = [np.concatenate([np.zeros(0, np.int64), *x]) for x in both]
            kinds = np.repeat(np.arange(4), [len(used), len(lw), len(rw), len(ends[0])])
            columns = kinds, np.concatenate([used // n, lw, lk, ends[0]]), np.concatenate([used % n, rk, rw, ends[1]]), np.concatenate([counts[used], lc, rc, np.ones(len(ends[0]), np.int64)])
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["kind", "left", "right", "c"])

    return run


def _moves(texts: DataFrame, core: Core, rest: DataFrame) -> np.ndarray:
    """Counts of (class, next class) over all tokens."""
    n = CLASSES + 1 + OPEN_CLASSES
    found, path = written(texts.mapInArrow(_count_moves(texts.sparkSession.sparkContext.broadcast(core)), "kind long, left long, right long, c long"), "moves")
    classes = rest.select("word", "cls")
    left, right = F.col("kind").isin(1, 3), F.col("kind").isin(2, 3)
    named = found.where(left).join(classes, F.col("left") == F.col("word")).select("kind", F.col("cls").alias("left"), "right", "c")
    found = found.where(~left).unionByName(named).groupBy("kind", "left", "right").agg(F.sum("c").alias("c"))
    named = found.where(right).join(classes, F.col("right") == F.col("word")).select("kind", "left", F.col("cls").alias("right"), "c")
    found = found.where(~right).unionByName(named)
    key, c = _gathered(found.select((F.col("left") * n + F.col("right")).alias("key"), "c"))
    removed(texts.sparkSession, path)
    moves = np.zeros(n * n)
    moves[key] = c
    return moves.reshape(n, n)


def _xlogx(x: np.ndarray) -> np.ndarray:
    return np.where(x > 0, x * np.log(np.maximum(x, 1e-300)), 0.0)


def class_likelihood(pairs: np.ndarray, classes: np.ndarray, n_classes: int) -> float:
    """What of the class-bigram log likelihood depends on the classes."""
    table = np.zeros((n_classes, n_classes))
    rows = np.zeros((n_classes, pairs.shape[1]))
    np.add.at(rows, classes, pairs)
    np.add.at(table.T, classes, rows.T)
    return float(_xlogx(table).sum() - _xlogx(table.sum(1)).sum() - _xlogx(table.sum(0)).sum())


def exchange(pairs: np.ndarray, n_classes: int = CLASSES, sweeps: int = SWEEPS) -> np.ndarray:
    """Class (from 1) of each word but the first, which is the end and stays alone in class 0.

    ``pairs`` counts word bigrams, words by descending count.  Each word in turn goes to the class of
    largest likelihood, the first of equals; sweeps end when no word moves."""
    n = len(pairs)
    k = n_classes + 1
    classes = np.where(np.arange(n) == 0, 0, (np.arange(n) - 1) % n_classes + 1)
    one = np.eye(k)[classes]
    left, right = one.T @ pairs, pairs @ one  # class to word, word to class
    table = left @ one
    for _ in range(sweeps):
        moved = 0
        for w in range(1, n):
            old = classes[w]
            into, out, own = left[:, w].copy(), right[w].copy(), pairs[w, w]
            into[old] -= own
            out[old] -= own
            table[:, old] -= into
            table[old] -= out
            table[old, old] -= own
            rows, cols = table.sum(1), table.sum(0)
            # gain of adding the word to each class c: its row, its column and its corner change
            gain = (_xlogx(table + into[:, None]) - _xlogx(table)).sum(0) + (_xlogx(table + out[None, :]) - _xlogx(table)).sum(1)
            d = np.diag(table)
            gain += _xlogx(d + into + out + own) - _xlogx(d + into) - _xlogx(d + out) + _xlogx(d)
            size_out, size_in = out.sum() + own, into.sum() + own
            gain -= _xlogx(rows + size_out) - _xlogx(rows) + _xlogx(cols + size_in) - _xlogx(cols)
            gain[0] = -np.inf
            new = int(np.argmax(gain))
            if gain[new] <= gain[old] + 1e-9:
                new = int(old)
            table[:, new] += into
            table[new] += out
            table[new, new] += own
            if new != old:
                moved += 1
                classes[w] = new
                left[old] -= pairs[w]
                left[new] += pairs[w]
                right[:, old] -= pairs[:, w]
                right[:, new] += pairs[:, w]
        if not moved:
            break
    return classes


@dataclass
class Model:
    core: Core
    moves: np.ndarray
    emit: np.ndarray
    total: int
    distinct: int
    class_total: np.ndarray
    class_distinct: np.ndarray


def _packed(batches):
    for batch in batches:
        columns = [pa.array([batch.column(i).to_numpy().astype(np.int64).tobytes()], pa.binary()) for i in (0, 1)]
        yield pa.RecordBatch.from_arrays(columns, names=["keys", "counts"])


def _gathered(frame: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Summed counts of a bounded key space, as bytes and not as row objects."""
    keys, counts = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for k, c in frame.groupBy("key").agg(F.sum("c").alias("c")).mapInArrow(_packed, "keys binary, counts binary").collect():
        keys.append(np.frombuffer(bytes(k), np.int64))
        counts.append(np.frombuffer(bytes(c), np.int64))
    return np.concatenate(keys), np.concatenate(counts)


def _in_core(vocabulary: DataFrame, limit: int) -> Column:
    """Is a word of the vocabulary in the core: the end, or one of the ``limit`` commonest words that occur
    twice or more, the first by hash of equally common ones?"""
    held = F.col("word") == int(END.astype(np.int64))
    kept = 0
    for c, n in vocabulary.where("c > 1").groupBy("c").count().orderBy(F.desc("c")).toLocalIterator():
        if kept + n > limit:
            last = vocabulary.where(F.col("c") == c).orderBy("word").limit(limit - kept).agg(F.max("word")).first()[0]
            return held | (F.col("c") > c) | ((F.col("c") == c) & (F.col("word") <= last) if last is not None else F.lit(False))
        kept += n
    return held | (F.col("c") > 1)


def learn(texts: DataFrame, text_col: str = "text", core_words: int = CORE_WORDS) -> tuple[Model, DataFrame]:
    """The model, and the table (word, c, cls) of all training words outside the core.

    Null and empty texts are their end alone, repeated rows count each; other columns are not read.  From
    an empty table comes a model that knows no word."""
    with batches_of(texts.sparkSession, ROWS_AT_ONCE):
        return _learn(texts, text_col, core_words)


def _learn(texts: DataFrame, text_col: str, core_words: int) -> tuple[Model, DataFrame]:
    spark = texts.sparkSession
    send = spark.sparkContext.broadcast
    texts = texts.select(F.col(text_col).alias("text"))
    vocabulary, vocabulary_at = written(texts.mapInArrow(_count_words, "word long, opened long, c long").groupBy("word").agg(F.max("opened").alias("opened"), F.sum("c").alias("c")), "vocabulary")
    total, distinct, repeated = vocabulary.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*"), F.count_if(F.col("c") > 1)).first()
    core_word = _in_core(vocabulary, core_words)
    found, counts = _gathered(vocabulary.where(core_word).select(F.col("word").alias("key"), "c"))
    hashes = found.view(np.uint64)
    order = np.argsort(hashes)
    hashes, counts = hashes[order], counts[order]
    # by descending count, the end first
    by_count = np.lexsort((hashes, -counts, hashes != END))
    n_exchange = min(EXCHANGE_WORDS, len(hashes))
    classes = np.zeros(len(hashes), dtype=np.int64)
    words = Words(hashes)
    sent = send(words)
    if len(hashes):
        rank = np.full(len(hashes), -1, dtype=np.int32)
        rank[by_count[:n_exchange]] = np.arange(n_exchange)
        pairs = np.zeros((n_exchange, n_exchange))
        key, c = _gathered(texts.mapInArrow(_count_pairs(sent, send(rank)), "key long, c long"))
        pairs[key // n_exchange, key % n_exchange] = c
        settled = exchange(pairs)
        classes[:] = -1
        classes[by_count[:n_exchange]] = settled
        one = np.eye(CLASSES + 1)[settled]
        table = one.T @ pairs @ one + FLOOR
        forward = np.log(table / table.sum(1, keepdims=True))  # [before, class]
        behind = np.log(table / table.sum(1, keepdims=True)).T  # [after, class]
        # one exchange move each: likelihood of the neighbours' classes, given the class
        gains = np.concatenate([forward - np.log(table.sum(0) / table.sum()), behind])
        outside = repeated > int((counts > 1).sum())
        sides = texts.mapInArrow(_count_sides(sent, send(classes.astype(np.int16)), outside), "word long, key long, c long").repartition("word").groupBy("word", "key").agg(F.sum("c").alias("c"))
        if outside:
            sides = sides.join(vocabulary.where("c > 1").select("word"), "word", "left_semi")
        lists = sides.groupBy("word").agg(F.collect_list(F.struct("key", "c")).alias("s"))
        best, best_at = written(lists.select("word", "s.key", "s.c").mapInArrow(_best_class(send(gains)), "word long, best long"), "best")
        # a core word without a neighbour in the exchange goes to the first class
        key, c = _gathered(best.select(F.col("word").alias("key"), F.col("best").alias("c")))
        at = words.places(key.view(np.uint64))
        classes[at[at >= 0]] = c[at >= 0]
        classes[classes < 0] = 1
    else:
        best, best_at = written(spark.createDataFrame([], "word long, best long"), "best")
    core = Core(words, counts, classes)
    learned = F.when(F.col("c") > 1, F.coalesce("best", F.lit(1))).otherwise(F.col("opened") + CLASSES + 1)
    others = vocabulary.where(~core_word)
    rest, _ = written(others.join(best, "word", "left").select("word", "c", learned.cast("long").alias("cls")), "rest")
    removed(spark, vocabulary_at, best_at)
    n = CLASSES + 1 + OPEN_CLASSES
    moves = _moves(texts, core, rest)
    share = (moves.sum(0) + 1) / (moves.sum() + n)
    moves = np.log10((moves + TRANSITION_FLOOR * share) / (moves.sum(1, keepdims=True) + TRANSITION_FLOOR))
    class_total, class_distinct = np.bincount(classes, weights=counts, minlength=n).astype(float), np.bincount(classes, minlength=n)
    for cls, c, v in rest.groupBy("cls").agg(F.sum("c"), F.count("*")).collect():
        class_total[cls] += c
        class_distinct[cls] += v
    emit = np.log10(np.maximum(counts, 1) / np.maximum(class_total[classes], 1)) if len(hashes) else np.zeros(0)
    return Model(core, moves, emit, int(total), int(distinct), class_total, class_distinct), rest


def _score(sent):
    """Of ``_row`` and the text: sums over core words and the moves between them; and for each other
    word its hash and its place, open class and the classes of core words beside it, in one number."""

    def run(batches):
        m = sent.value
        unit = np.log10((m.core.counts + FLOOR) / (m.total + FLOOR * (m.distinct + 1)))
        for batch in batches:
            rows = batch.num_rows
            n, known = np.zeros(rows, np.int64), np.zeros(rows, np.int64)
            base, score = np.zeros(rows), np.zeros(rows)
            words, turns, sizes = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], np.zeros(rows, np.int64)
            for t in tokens_of(batch.column(1)):
                to = slice(t.first_row, t.first_row + len(t.bounds) - 1)
                at, cls = m.core.classes_of(t)
                held = at >= 0
                own = np.where(held, at, 0)
                near = np.where(held, cls, -1)
                left, right = _before(near, t.bounds, 0), np.append(near[1:], -1)
                both = held & (left >= 0)
                per_word = np.where(both, m.moves[left, cls], 0) + (np.where(held, m.emit[own], 0) if len(m.emit) else 0)
                begin = t.bounds[:-1]
                n[to] = np.diff(t.bounds)
                known[to] = np.add.reduceat(held.astype(np.int64), begin)
                base[to] = np.add.reduceat(np.where(held, unit[own], 0) if len(unit) else np.zeros(len(at)), begin)
                score[to] = np.add.reduceat(per_word, begin)
                sizes[to] = n[to] - known[to]
                right[t.bounds[1:] - 1] = -1
                far = np.flatnonzero(~held)
                place = far - np.repeat(begin, np.diff(t.bounds))[far]
                words.append(t.hashes[far].view(np.int64))
                turns.append(((place * KEYS + t.open_class[far]) * KEYS + left[far] + 1) * KEYS + right[far] + 1)
            bounds = pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32))
            lists = [pa.ListArray.from_arrays(bounds, pa.array(np.concatenate(x))) for x in (words, turns)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, (n, known, base, score)), *lists, batch.column(2)], names=[*SCORED, "kept"])

    return run


def _score_turns(sent):
    """(_row, n_known, base, score) of the words outside the core, from lists of numbers as above, counts
    and classes."""

    def run(batches):
        m = sent.value
        n = CLASSES + 1 + OPEN_CLASSES
        sizes = np.maximum(m.class_total, 1)
        unseen = np.where(m.class_total > 0, DISCOUNT * m.class_distinct / sizes, 1.0)
        for batch in batches:
            lists = batch.column(1)
            row = np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy()))
            packed, c, cls = (batch.column(i).flatten().to_numpy() for i in (1, 2, 3))
            order = np.lexsort((packed, row))
            row, packed, c, cls = row[order], packed[order], c[order], cls[order]
            place, left, right = packed // KEYS**3, packed // KEYS % KEYS - 1, packed % KEYS - 1
            cls = np.where(c > 0, cls, packed // KEYS**2 % KEYS + CLASSES + 1)
            before = np.where(left >= 0, left, np.concatenate([[0], cls[:-1]]))
            given = np.where(c > 0, (c - np.where(cls > CLASSES, DISCOUNT, 0.0)) / sizes[cls], unseen[cls % n])
            score = m.moves[before, cls] + np.where(right >= 0, m.moves[cls, right], 0) + np.log10(np.maximum(given, 1e-300))
            base = np.log10((c + FLOOR) / (m.total + FLOOR * (m.distinct + 1)))
            sums = [np.bincount(row, x, batch.num_rows) for x in (base, score)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.bincount(row, c > 0, batch.num_rows).astype(np.int64)), *map(pa.array, sums)], names=["_row", "k", "b", "s"])

    return run


SCORED = ("_row", "n", "known", "base", "score", "words", "turns")
ADDED = ("n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")


def scored(docs: DataFrame, model: Model, rest: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` without its text, with ``n_tokens``, ``n_known``, ``train_tokens``, ``base_score``,
    ``score`` (log10 probability of the whole text and its end) and ``perplexity``; columns of these
    names are replaced, all others stay as they are.

    A null or empty text is its end alone.  Words outside the core are looked up in ``rest`` by a
    join; unknown ones count 0 there.  Every row is scored, repeated ones too; an empty table gives an
    empty result.
    """
    spark = docs.sparkSession
    kept, back = set_aside(docs, text_col, *ADDED)
    rows = docs.select(F.monotonically_increasing_id().alias("_row"), F.col(text_col).cast("string").alias("text"), kept.alias("kept"))
    long, double, longs = T.LongType(), T.DoubleType(), T.ArrayType(T.LongType())
    schema = T.StructType([*(T.StructField(name, kind) for name, kind in zip(SCORED, (long, long, long, double, double, longs, longs), strict=True)), rows.schema["kept"]])
    sent = spark.sparkContext.broadcast(model)
    with batches_of(spark, ROWS_AT_ONCE):
        part, _ = written(rows.mapInArrow(_score(sent), schema), "scored")

    tail = part.select("_row", F.explode(F.arrays_zip("words", "turns")).alias("w")).select("_row", F.col("w.words").alias("word"), F.col("w.turns").alias("turn"))
    tail = tail.join(rest, "word", "left").groupBy("_row").agg(F.collect_list(F.struct("turn", F.coalesce("c", F.lit(0)).alias("c"), F.coalesce("cls", F.lit(0)).alias("cls"))).alias("t"))
    slim = Model(Core(Words(np.zeros(0, np.uint64)), np.zeros(0), np.zeros(0, np.int64)), model.moves, np.zeros(0), model.total, model.distinct, model.class_total, model.class_distinct)
    turns = tail.select("_row", "t.turn", "t.c", "t.cls").mapInArrow(_score_turns(spark.sparkContext.broadcast(slim)), "_row long, k long, b double, s double")
    zero = F.lit(0.0)
    all_rows = part.drop("words", "turns").join(turns, "_row", "left").withColumn("score", F.col("score") + F.coalesce("s", zero))
    return all_rows.select(
        *back, F.col("n").alias("n_tokens"), (F.col("known") + F.coalesce("k", F.lit(0))).alias("n_known"), F.lit(model.total).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("b", zero)).alias("base_score"), "score", F.pow(F.lit(10.0), -F.col("score") / F.col("n")).alias("perplexity"),
    )
