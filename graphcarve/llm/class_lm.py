"""LM scoring with Brown class-based bigrams.

Words are counted over the whole training corpus into a distributed table. Every word seen MIN_COUNT times or more gets its class by exchange, from the classes that stand beside it:

1. seed: the commonest words, and word endings that stand for all others, are clustered on the driver, each unit in turn moving to the class of greatest bigram likelihood;
2. rounds: each of the HEAD commonest words, half of them at a time, leaves its class for that of greatest likelihood against the class table of the round's start;
3. all further words of MIN_COUNT or more do so once, in a distributed table (word, class) that grows with the vocabulary. Rarer and new words keep the class of their ending.

A text's probability is, word by word, weight * P(class | class before) * P(word | class) + (1 - weight) * P_base(word), with class transitions and word emissions smoothed; a sum of log10.

Texts are read once, into numbers for head words (bounded in number and length, so they travel to the workers) and the bytes of all others; training and scoring work on that table, and
what lies beside the other words is scored after a join with the lexicon, so nothing bounds the vocabulary.

Defined cases: null and empty texts are one end token; a null id is learnt from and not held out; repeated rows are counted and scored each on its own; without any
training text every token is unknown; an empty table gives an empty result; other columns are not read. Very long texts are whole rows; equal gains keep a word in its class, or else go to the
lowest class.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, drop_written, map_batches, tune, written
from graphcarve.llm.labelled import held_out

HEAD, HEAD_BYTES = 200_000, 64
COMMON, ENDINGS, CLASSES, SWEEPS = 600, 400, 64, 4
ROUNDS, MIN_COUNT = 2, 3
ENDING_BYTES = 3
WEIGHT, DISCOUNT, PULL = 0.95, 0.75, 20.0
#: Distinct words a task gathers before it passes their counts on, and words whose unit a worker remembers.
GATHERED, REMEMBERED = 200_000, 300_000
#: Tokens a task adds up at a time.
HELD = 2_000_000
#: Rows of contexts whose words choose their class at a time.
KEYED = 20_000
MARKS = bytes(range(33, 48)) + bytes(range(58, 65)) + bytes(range(91, 97)) + bytes(range(123, 127))


def tokens(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def ending(word: bytes) -> bytes:
    return word.rstrip(MARKS)[-ENDING_BYTES:]


def word_counts(texts: DataFrame, text: str = "text") -> DataFrame:
    """(word binary, n), without the end tokens."""

    def run(batches):
        found: Counter[bytes] = Counter()

        def out():
            yield batch_of(word=pa.array(list(found), pa.binary()), n=pa.array(list(found.values()), pa.int64()))
            found.clear()

        for batch in batches:
            for t in batch.column(0).to_pylist():
                found.update(tokens(t))
            if len(found) >= GATHERED:
                yield from out()
        yield from out()

    return texts.select(text).mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


@dataclass
class Units:
    """Unit 0 is the end of a text, 1 every other word; common words and endings follow."""

    words: dict[bytes, int]
    endings: dict[bytes, int]
    _seen: dict[bytes, int] = field(default_factory=dict, repr=False)

    def __len__(self) -> int:
        return 2 + len(self.words) + len(self.endings)

    def __getstate__(self):
        return self.__dict__ | {"_seen": {}}

    def of(self, word: bytes) -> int:
        u = self._seen.get(word)
        if u is None:
            if len(self._seen) >= REMEMBERED:
                self._seen.clear()
            u = self.words.get(word)
            u = self._seen[word] = self.endings.get(ending(word), 1) if u is None else u
        return u


def choose_units(counts: DataFrame) -> Units:
    short = counts.where(F.octet_length("word") <= HEAD_BYTES)
    common = [bytes(r["word"]) for r in short.orderBy(F.desc("n"), "word").limit(COMMON).collect()]
    taken = set(common)

    def make():
        def step(batch: pa.RecordBatch):
            found: Counter[bytes] = Counter()
            for w, n in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if w not in taken:
                    found[ending(w)] += n
            yield batch_of(ending=pa.array(list(found), pa.binary()), n=pa.array(list(found.values()), pa.int64()))

        return step

    ends = map_batches(counts.select("word", "n"), make, "ending binary, n long").groupBy("ending").agg(F.sum("n").alias("n"))
    best = [bytes(r["ending"]) for r in ends.orderBy(F.desc("n"), "ending").limit(ENDINGS).collect()]
    return Units({w: i + 2 for i, w in enumerate(common)}, {e: i + 2 + len(common) for i, e in enumerate(best)})


@dataclass
class Head:
    """The words that travel to the workers. Code 0 is the end of a text, i + 1 the word at place i; a word outside has code -1 - unit."""

    words: list[bytes]
    counts: np.ndarray


def encode(docs: DataFrame, head: Head, units: Units, key: str = "doc_id", text: str = "text", *more: Column) -> DataFrame:
    """(_key, codes, rest, and the columns asked for): codes of all tokens with the end, as little-endian 32-bit numbers, and the words outside the head in their order. Written."""
    shared = docs.sparkSession.sparkContext.broadcast((head.words, units))

    def run(batches):
        names, units = shared.value
        place = {w: i + 1 for i, w in enumerate(names)}
        for batch in batches:
            codes, rests = [], []
            for t in batch.column(1).to_pylist():
                ws = tokens(t)
                code = np.zeros(len(ws) + 1, "<i4")
                code[:-1] = np.fromiter((place.get(w, -1) for w in ws), np.int64, len(ws))
                out = np.flatnonzero(code < 0)
                rest = [ws[i] for i in out.tolist()]
                code[out] = [-1 - units.of(w) for w in rest]
                codes.append(code.tobytes())
                rests.append(rest)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codes, pa.binary()), pa.array(rests, pa.list_(pa.binary())), *batch.columns[2:]], names=["_key", "codes", "rest", *batch.schema.names[2:]])

    picked = docs.select(F.col(key).alias("_key"), F.col(text).alias("_text"), *more)
    kinds = [f"{f.name} {f.dataType.simpleString()}" for f in picked.schema.fields[2:]]
    return written(picked.mapInArrow(run, ", ".join([f"_key {picked.schema['_key'].dataType.simpleString()}", "codes binary", "rest array<binary>", *kinds])), "lm-codes")


def flat(codes: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(codes.to_pylist()), "<i4")


def tallied(batches: Iterable[pa.RecordBatch], keys) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Distinct values of keys(batch) with their numbers, some millions of values at a time."""
    waiting, held = [], 0
    for batch in batches:
        waiting.append(keys(batch))
        held += len(waiting[-1])
        if held > HELD:
            yield np.unique(np.concatenate(waiting), return_counts=True)
            waiting, held = [], 0
    if held:
        yield np.unique(np.concatenate(waiting), return_counts=True)


def pair_counts(codes: DataFrame, values: np.ndarray, size: int) -> np.ndarray:
    """size x size counts of neighbouring values[code] over all texts, the end before the first word; added up in each task, then by Spark; at most size squared rows come to the driver.
    values holds those of units of words outside the head at its end, in falling order, so that negative codes find them."""
    shared = codes.sparkSession.sparkContext.broadcast(values)

    def run(batches):
        values, total = shared.value, np.zeros(size * size, np.int64)
        for batch in batches:
            at = values[flat(batch.column(0))]
            total += np.bincount(np.concatenate(([0], at[:-1])) * size + at, minlength=size * size)
        pair = np.flatnonzero(total)
        yield batch_of(pair=pa.array(pair, pa.int32()), n=pa.array(total[pair], pa.int64()))

    got = codes.select("codes").mapInArrow(run, "pair int, n long").groupBy("pair").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(size * size, np.int64)
    out[got.column("pair").to_numpy()] = got.column("n").to_numpy()
    return out.reshape(size, size)


def by_code(head_values: np.ndarray, unit_values: np.ndarray) -> np.ndarray:
    """One array that codes index: 0 the end, then head words, and -1 - unit from the back."""
    return np.concatenate((head_values, unit_values[::-1]))


def gathered(contexts: DataFrame, key: str) -> DataFrame:
    """(key, ctx, n) with rows of a key together: ctx < k is a class on the left, above it one on the right. Added up by key and class first, so a key has 2 * CLASSES rows at most."""
    return contexts.groupBy(key, "ctx").agg(F.sum("n").alias("n")).repartition(key).sortWithinPartitions(key)


def whole_keys(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray, np.ndarray]]:
    """Keys, first row of each, ctx and n, of rows sorted by key; no key is cut in two."""
    kept: list[pa.RecordBatch] = []
    held = 0

    def out(table: pa.Table, whole: bool):
        key = table.column(0).combine_chunks()
        new = np.concatenate(([True], pa.compute.not_equal(key[1:], key[:-1]).to_numpy(zero_copy_only=False)))
        first = np.flatnonzero(new)
        end = len(key) if whole else int(first[-1])
        first = first[first < end]
        part = table.slice(0, end)
        return (key.take(pa.array(first)), first, part.column(1).to_numpy(), part.column(2).to_numpy()), table.slice(end)

    for batch in batches:
        kept.append(batch)
        held += batch.num_rows
        if held >= KEYED:
            ready, rest = out(pa.Table.from_batches(kept), False)
            if len(ready[1]):
                yield ready
            kept = rest.to_batches()
            held = rest.num_rows
    if held:
        yield out(pa.Table.from_batches(kept), True)[0]


def best_class(start: np.ndarray, ctx: np.ndarray, n: np.ndarray, own: np.ndarray, table: np.ndarray) -> np.ndarray:
    """The class of greatest change of the bigram likelihood for each word, taken out of its own class; class 0 belongs to the end."""
    f = lambda x: x * np.log(np.maximum(x, 1.0))
    k, n = len(table), n.astype(float)
    word = np.repeat(np.arange(len(own)), np.diff(np.append(start, len(ctx))))
    both = np.vstack((table, table.T)).astype(float)
    with_word, at = both[ctx], own[word]
    gain = f(with_word + n[:, None]) - f(with_word)
    mine = both[ctx, at]
    gain[np.arange(len(ctx)), at] = f(mine) - f(np.maximum(mine - n, 0))
    gain = np.add.reduceat(gain, start, axis=0)
    total = np.add.reduceat(n, start) / 2
    for sums in (both[:k].sum(axis=1), both[:k].sum(axis=0)):
        change = f(sums[None, :] + total[:, None]) - f(sums)[None, :]
        change[np.arange(len(own)), own] = f(sums[own]) - f(np.maximum(sums[own] - total, 0))
        gain -= change
    gain[:, 0] = -np.inf
    best = gain.argmax(axis=1)
    rows = np.arange(len(own))
    return np.where(gain[rows, best] > gain[rows, own] + 1e-9, best, own)


def exchange_head(codes: DataFrame, classes: np.ndarray, ending_classes: np.ndarray, table: np.ndarray, half: int) -> np.ndarray:
    """Classes of head words (place 0: the end) after those of one half moved, given the class table. At most HEAD numbers come to the driver."""
    k = len(table)
    shared = codes.sparkSession.sparkContext.broadcast((classes, ending_classes, table))

    def beside(batches):
        classes, ending_classes, _ = shared.value
        cls = by_code(classes, ending_classes)

        def keys(batch):
            code = flat(batch.column(0))
            at = cls[code]
            moves = (code > 0) & (code % 2 == half)
            left, right = np.concatenate(([0], at[:-1])), np.concatenate((at[1:], [0]))
            own = code[moves].astype(np.int64) * (2 * k)
            return np.concatenate((own + left[moves], own + k + right[moves]))

        for key, n in tallied(batches, keys):
            yield batch_of(code=pa.array(key // (2 * k), pa.int32()), ctx=pa.array(key % (2 * k), pa.int32()), n=pa.array(n, pa.int64()))

    def move(batches):
        classes, _, table = shared.value
        for code, start, ctx, n in whole_keys(batches):
            yield batch_of(code=code, cls=pa.array(best_class(start, ctx, n, classes[code.to_numpy()], table), pa.int32()))

    words = gathered(codes.select("codes").mapInArrow(beside, "code int, ctx int, n long"), "code")
    got = words.mapInArrow(move, "code int, cls int").toArrow()
    out = classes.copy()
    out[got.column("code").to_numpy()] = got.column("cls").to_numpy()
    return out


def exchange_rest(codes: DataFrame, classes: np.ndarray, ending_classes: np.ndarray, units: Units, table: np.ndarray) -> tuple[DataFrame, np.ndarray]:
    """(word, cls) of all words outside the head that were seen MIN_COUNT times or more, written, and the class table with these words moved. Where two such words meet, each counts as standing beside
    the ending of the other, and cells that go below zero by that are zero."""
    k = len(table)
    shared = codes.sparkSession.sparkContext.broadcast((classes, ending_classes, table, units))

    def beside(batches):
        classes, ending_classes, _, _ = shared.value
        cls = by_code(classes, ending_classes)
        for batch in batches:
            code = flat(batch.column(0))
            at, out = cls[code], code < 0
            if not out.any():
                continue
            left, right = np.concatenate(([0], at[:-1]))[out], np.concatenate((at[1:], [0]))[out]
            word = batch.column(1).flatten().dictionary_encode()
            own = word.indices.to_numpy().astype(np.int64) * (2 * k)
            key, n = np.unique(np.concatenate((own + left, own + k + right)), return_counts=True)
            yield batch_of(word=word.dictionary.take(pa.array(key // (2 * k))), ctx=pa.array(key % (2 * k), pa.int32()), n=pa.array(n, pa.int64()))

    def move(batches):
        _, ending_classes, table, units = shared.value
        delta = np.zeros((k, k), np.int64)
        for names, start, ctx, n in whole_keys(batches):
            own = ending_classes[np.fromiter(map(units.of, names.to_pylist()), np.int64, len(names))]
            often = np.add.reduceat(n, start) >= 2 * MIN_COUNT  # each occurrence has a left and a right
            best = np.where(often, best_class(start, ctx, n, own, table), own)
            per = np.diff(np.append(start, len(ctx)))
            was, now, left = own.repeat(per), best.repeat(per), ctx < k
            for to, sign in ((was, -1), (now, 1)):
                np.add.at(delta, (ctx[left], to[left]), sign * n[left])
                np.add.at(delta, (to[~left], ctx[~left] - k), sign * n[~left])
            word = names.filter(pa.array(often))
            yield batch_of(word=word, cls=pa.array(best[often], pa.int32()), pair=pa.nulls(len(word), pa.int32()), n=pa.nulls(len(word), pa.int64()))
        pair = np.flatnonzero(delta)
        yield batch_of(word=pa.nulls(len(pair), pa.binary()), cls=pa.nulls(len(pair), pa.int32()), pair=pa.array(pair, pa.int32()), n=pa.array(delta.ravel()[pair], pa.int64()))

    words = gathered(codes.select("codes", "rest").mapInArrow(beside, "word binary, ctx int, n long"), "word")
    got = written(words.mapInArrow(move, "word binary, cls int, pair int, n long"), "lm-classes")
    delta = got.where(F.col("pair").isNotNull()).groupBy("pair").agg(F.sum("n").alias("n")).toArrow()
    table = table.ravel().copy()
    table[delta.column("pair").to_numpy()] += delta.column("n").to_numpy()
    return got, np.maximum(table, 0).reshape(k, k)


def exchange(n: np.ndarray, classes: int = CLASSES, sweeps: int = SWEEPS) -> np.ndarray:
    """Class of each unit. Each unit in turn leaves its class and joins that with which the class bigram likelihood is greatest; unit 0 keeps class 0 for itself."""
    units = len(n)
    k = max(2, min(classes, units))
    order = np.argsort(-(n.sum(axis=0) + n.sum(axis=1)), kind="stable")
    order = order[order != 0]
    at = np.zeros(units, np.int64)
    at[order] = 1 + np.arange(len(order)) % (k - 1)
    f = lambda x: x * np.log(np.maximum(x, 1))
    table = np.zeros((k, k))
    np.add.at(table, (at[:, None].repeat(units, 1), at[None, :].repeat(units, 0)), n)
    for _ in range(sweeps):
        moved = 0
        for u in order:
            out, into, own = np.bincount(at, weights=n[u], minlength=k), np.bincount(at, weights=n[:, u], minlength=k), n[u, u]
            c = at[u]
            out[c] -= own
            into[c] -= own
            table[c] -= out
            table[:, c] -= into
            table[c, c] -= own
            rows, cols = table.sum(axis=1), table.sum(axis=0)
            base = f(table)
            gain = (f(table + out) - base).sum(axis=1) + (f(table + into[:, None]) - base).sum(axis=0)
            d = np.diag(table)
            gain += f(d + out + into + own) - f(d + out) - f(d + into) + f(d)
            gain -= f(rows + out.sum() + own) - f(rows) + f(cols + into.sum() + own) - f(cols)
            gain[0] = -np.inf
            best = int(np.argmax(gain))
            if gain[best] <= gain[c] + 1e-9:
                best = c
            moved += best != c
            at[u] = best
            table[best] += out
            table[:, best] += into
            table[best, best] += own
        if not moved:
            break
    return at


@dataclass
class Model:
    """ending_classes: class of each unit, for words without one of their own; n_tokens, n_types: of the training tokens, ends included; transition: class x class; class_tokens, class_types: words
    in each class."""

    units: Units
    ending_classes: np.ndarray
    transition: np.ndarray
    class_tokens: np.ndarray
    class_types: np.ndarray
    n_tokens: int
    n_types: int
    n_ends: int

    def base(self, count: np.ndarray) -> np.ndarray:
        return (count + 1.0) / (self.n_tokens + self.n_types + 1.0)

    def emission(self, count: np.ndarray, cls: np.ndarray) -> np.ndarray:
        """Absolute discounting: what is taken from the words of a class is the probability of a new word in it."""
        total = np.maximum(self.class_tokens[cls], 1.0)
        return np.where(count > 0, np.maximum(count - DISCOUNT, 0) / total, (DISCOUNT * self.class_types[cls] + 1e-9) / total)


def transitions(table: np.ndarray) -> np.ndarray:
    share = table.sum(axis=0) + 1e-9
    return (table + PULL * share / share.sum()) / (table.sum(axis=1, keepdims=True) + PULL)


def head_words(counts: DataFrame, most: int = HEAD) -> DataFrame:
    """The commonest words, at most so many: whole steps of an eighth of a power of two of the count, chosen from their histogram, so that no task sorts the vocabulary."""
    short = counts.where(F.octet_length("word") <= HEAD_BYTES).withColumn("_step", F.floor(F.log2("n") * 8).cast("int"))
    steps = {r["_step"]: r["count"] for r in short.groupBy("_step").count().collect()}  # a few hundred rows
    least, total = max(steps, default=0) + 1, 0
    for step in sorted(steps, reverse=True):
        total += steps[step]
        if total > most:
            break
        least = step
    return short.where(F.col("_step") >= least).drop("_step")


def head_of(counts: DataFrame) -> Head:
    got = head_words(counts).select("word", "n").toArrow()  # HEAD rows at most
    order = np.argsort(got.column("word").to_numpy(zero_copy_only=False), kind="stable") if got.num_rows else np.zeros(0, np.int64)
    got = got.take(pa.array(order))
    return Head(got.column("word").to_pylist(), got.column("n").to_numpy())


def fit(codes: DataFrame, counts: DataFrame, head: Head, units: Units) -> tuple[Model, DataFrame, np.ndarray]:
    """From encoded training texts: the model, the lexicon (word, n, cls), written, and the classes of the end and the head words."""
    unit_of = np.concatenate(([0], np.fromiter(map(units.of, head.words), np.int64, len(head.words))))
    n = pair_counts(codes, by_code(unit_of, np.arange(len(units))), len(units))
    ending_classes = exchange(n)
    k = int(ending_classes.max()) + 1
    classes = ending_classes[unit_of]
    table = np.zeros((k, k), np.int64)
    np.add.at(table, (ending_classes[:, None].repeat(len(n), 1), ending_classes[None, :].repeat(len(n), 0)), n)
    for r in range(ROUNDS):
        classes = exchange_head(codes, classes, ending_classes, table, r % 2)
        table = pair_counts(codes, by_code(classes, ending_classes), k)
    moved, table = exchange_rest(codes, classes, ending_classes, units, table)
    shared = codes.sparkSession.sparkContext.broadcast((head.words, classes, ending_classes, units))

    def make():
        names, classes, ending_classes, units = shared.value
        known = dict(zip(names, classes[1:].tolist(), strict=True))

        def step(batch: pa.RecordBatch):
            cls = [known.get(w, c) if c is None else c for w, c in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            cls = [int(ending_classes[units.of(w)]) if c is None else c for w, c in zip(batch.column(0).to_pylist(), cls, strict=True)]
            yield batch_of(word=batch.column(0), n=batch.column(1), cls=pa.array(cls, pa.int32()))

        return step

    own = moved.where(F.col("word").isNotNull()).select("word", "cls")
    lexicon = written(map_batches(counts.join(own, "word", "left").select("word", "n", "cls"), make, "word binary, n long, cls int"), "lm-lexicon")
    drop_written(moved)
    class_tokens, class_types = np.zeros(k), np.zeros(k)
    for r in lexicon.groupBy("cls").agg(F.sum("n").alias("n"), F.count("*").alias("types")).collect():
        class_tokens[r["cls"]], class_types[r["cls"]] = r["n"], r["types"]
    words, types, ends = int(class_tokens.sum()), int(class_types.sum()), int(n[:, 0].sum())
    class_tokens[0], class_types[0] = ends, 1.0 * (ends > 0)
    return Model(units, ending_classes, transitions(table), class_tokens, class_types, words + ends, types + (ends > 0), ends), lexicon, classes


def train(texts: DataFrame, text: str = "text") -> tuple[Model, DataFrame]:
    """The model and the lexicon (word, n, cls)."""
    tune(texts.sparkSession)
    counts = written(word_counts(texts, text), "lm-words")
    units, head = choose_units(counts), head_of(counts)
    codes = encode(texts.withColumn("_none", F.lit(0)), head, units, "_none", text)
    model, lexicon, _ = fit(codes, counts, head, units)
    drop_written(codes)
    drop_written(counts)
    return model, lexicon


def score(docs: DataFrame, model: Model, lexicon: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_tokens, n_known, base_score, score)."""
    tune(docs.sparkSession)
    head = head_of(lexicon)
    got = head_words(lexicon).select("word", "cls").toArrow()
    cls_of = dict(zip(got.column("word").to_pylist(), got.column("cls").to_pylist(), strict=True))
    classes = np.array([0, *(cls_of[w] for w in head.words)], np.int64)
    return score_codes(encode(docs, head, model.units, key, text), model, head, classes, lexicon).withColumnRenamed("_key", key)


def score_codes(codes: DataFrame, model: Model, head: Head, classes: np.ndarray, lexicon: DataFrame) -> DataFrame:
    """(_key, further columns of codes, n_tokens, n_known, base_score, score). Tokens that stand beside a word outside the head wait for its class."""
    spark = codes.sparkSession
    count = np.concatenate(([model.n_ends], head.counts))
    shared = spark.sparkContext.broadcast((classes, model.ending_classes, model.emission(count, classes), model.base(count), model.transition))
    kept = [f for f in codes.schema.fields if f.name not in ("codes", "rest")]
    known_end = int(model.n_ends > 0)

    def run(batches):
        classes, ending_classes, emission, base, step = shared.value
        cls, units = by_code(classes, ending_classes), len(ending_classes)
        emission, base = (np.concatenate((x, np.ones(units))) for x in (emission, base))
        for batch in batches:
            code = flat(batch.column(batch.schema.get_field_index("codes")))
            sizes = pa.compute.binary_length(batch.column(batch.schema.get_field_index("codes"))).to_numpy() // 4
            first = np.concatenate(([0], np.cumsum(sizes)[:-1])).astype(np.int64)
            out = code < 0
            waits = out | np.concatenate(([False], out[:-1]))
            at = cls[code]
            before = np.concatenate(([0], at[:-1]))
            p = np.where(waits, 1.0, WEIGHT * step[before, at] * emission[code] + (1 - WEIGHT) * base[code])
            add = lambda x: np.add.reduceat(x, first)
            where = np.flatnonzero(out)
            after = where + 1  # a text ends with its end, so there is a next token
            nexts = np.where(out[after], -1, at[after])
            runs = pa.StructArray.from_arrays(
                [
                    batch.column(batch.schema.get_field_index("rest")).flatten(),
                    pa.array(where - first.repeat(add(out.astype(np.int64))), pa.int64()),
                    pa.array(at[where], pa.int32()),
                    pa.array(np.where(np.concatenate(([False], out[:-1]))[where], -1, before[where]), pa.int32()),
                    pa.array(nexts, pa.int32()),
                    pa.array(emission[code[after]]),
                    pa.array(base[code[after]]),
                ],
                names=["word", "pos", "ending", "before", "after", "emits", "likely"],
            )
            offsets = np.concatenate(([0], np.cumsum(add(out.astype(np.int64))))).astype(np.int32)
            own = [batch.column(batch.schema.get_field_index(f.name)) for f in kept]
            rows = [pa.array(sizes, pa.int64()), pa.array(add((~out).astype(np.int64)) - 1 + known_end), pa.array(add(np.log10(base[code]))), pa.array(add(np.log10(p))), pa.ListArray.from_arrays(pa.array(offsets), runs)]
            yield pa.RecordBatch.from_arrays([*own, *rows], names=[*(f.name for f in kept), "n_tokens", "n_known", "base", "score", "tail"])

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in kept)
    tail = "array<struct<word: binary, pos: long, ending: int, before: int, after: int, emits: double, likely: double>>"
    scored = codes.mapInArrow(run, f"{kinds}, n_tokens long, n_known long, base double, score double, tail {tail}").withColumn("_row", F.monotonically_increasing_id())
    scored = written(scored, "lm-scored")
    # The rest of the words meet their counts and classes by a join; what classes emit and how they follow each other are tables of CLASSES and CLASSES squared numbers.
    k = len(model.transition)
    fixed = lambda x: F.split(F.lit(",".join(map(repr, x.ravel().astype(float).tolist()))), ",").cast("array<double>")
    step = lambda a, b: F.get(fixed(model.transition), a * k + b)
    tokens_ = scored.select("_row", F.explode("tail").alias("t")).select("_row", "t.*")
    met = tokens_.join(lexicon, "word", "left").select("_row", "pos", "before", "after", "emits", "likely", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("cls", "ending").alias("cls"))
    order = Window.partitionBy("_row").orderBy("pos")
    met = met.withColumn("before", F.when(F.col("before") < 0, F.lag("cls").over(order)).otherwise(F.col("before")))
    base = (F.col("n") + 1.0) / (model.n_tokens + model.n_types + 1.0)
    emission = F.when(F.col("n") > 0, F.greatest(F.col("n") - DISCOUNT, F.lit(0.0))).otherwise(DISCOUNT * F.get(fixed(model.class_types), F.col("cls")) + 1e-9) / F.get(fixed(np.maximum(model.class_tokens, 1.0)), F.col("cls"))
    own = F.log10(WEIGHT * step(F.col("before"), F.col("cls")) * emission + (1 - WEIGHT) * base)
    beside = F.when(F.col("after") >= 0, F.log10(WEIGHT * step(F.col("cls"), F.col("after")) * F.col("emits") + (1 - WEIGHT) * F.col("likely"))).otherwise(0.0)
    more = met.groupBy("_row").agg(F.sum((F.col("n") > 0).cast("long")).alias("known"), F.sum(F.log10(base)).alias("b"), F.sum(own + beside).alias("s"))
    plus = lambda a, b: F.col(a) + F.coalesce(b, F.lit(0))
    return scored.drop("tail").join(more, "_row", "left").select(*(f.name for f in kept), "n_tokens", plus("n_known", "known").alias("n_known"), plus("base", "b").alias("base_score"), plus("score", "s").alias("score"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    tune(spark)
    docs = documents(spark, sf_dir)
    counts = written(word_counts(docs.where(~held_out(7, 2))), "lm-words")
    units, head = choose_units(counts), head_of(counts)
    codes = encode(docs, head, units, "doc_id", "text", held_out(7, 2).alias("held_out"))
    model, lexicon, classes = fit(codes.where(~F.col("held_out")), counts, head, units)
    drop_written(counts)
    out = score_codes(codes, model, head, classes, lexicon)
    return out.select(F.col("_key").alias("doc_id"), "held_out", "n_tokens", "n_known", F.lit(model.n_tokens).cast("long").alias("train_tokens"), "base_score", "score")
