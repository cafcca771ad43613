"""Both trainings with the model as a table: no word, state or sentence of them comes to the driver.

Sentences and arcs are packed once into parts of bounded size, one row each, with the list of the words
and states that they name.  An iteration sends every part the rows of the model that it named, runs the dense
kernels on them, and adds up what parts send back by word and state.  The driver gets tags-by-tags
matrices and sums over words, however many words, states or parts there are.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernels import forward_backward, log0, softmax, viterbi
from ..sources.corpus import UNKNOWN
from ..sources.storage import discard, settle
from . import distributed
from .distributed import lists
from .lm import LanguageModel
from .sentence_em import add_rows, groups_of

#: Kinds of rows that arcs name; a key is three times the number of a state or word, and its kind.
_PAST, _FUTURE, _WORD = range(3)
#: Below zero are keys of sums: those of a part from -1 down, those over words from here down.
_STATS = -1_000_000


@dataclass
class Model:
    """``emis(key, e)``: a row a word, by its number, of weights that ``norm`` divides; zero is a forbidden tag.  ``logs`` sums the log emissions of permitted tags."""

    words: DataFrame
    unknown: int
    tags: list[str]
    trans: np.ndarray
    emis: DataFrame
    norm: np.ndarray
    logs: float

    def log_prior(self, prior: float) -> float:
        t = log0(self.trans)
        t[-1, -1] = 0
        return prior * (float(t.sum()) + self.logs)


@dataclass
class Parts:
    """``rows``, a row a part, and ``needs(part, slot, key)``: which row of the model stands at each place of a part's list."""

    rows: DataFrame
    needs: DataFrame
    number: int


def deal(spark: SparkSession, parts: int) -> list[int]:
    """A number for each part, such that hashing the numbers deals them out one a partition."""
    place = F.pmod(F.hash("id"), F.lit(parts))
    got = spark.range(parts * 40).groupBy(place.alias("place")).agg(F.min("id").alias("id")).orderBy("place").collect()
    labels = [r.id for r in got]
    # A partition that none of them reached shares with others.
    return labels + [parts * 40 + i for i in range(parts - len(labels))]


def in_order(words: DataFrame) -> tuple[DataFrame, int]:
    """``word, wid`` with dense numbers in the order of the words, and how many there are."""
    rows = words.select("word").distinct().repartitionByRange("word").sortWithinPartitions("word")
    rows = settle(rows.withColumn("place", F.monotonically_increasing_id()))
    part = F.shiftright("place", 33)
    counts = rows.groupBy(part.alias("p")).agg(F.count("*").alias("n")).orderBy("p").collect()
    before = np.concatenate([[0], np.cumsum([r.n for r in counts])])
    begin = words.sparkSession.createDataFrame([(r.p, int(b)) for r, b in zip(counts, before, strict=False)], "p long, begin long")
    wid = F.col("begin") + F.col("place").bitwiseAND(F.lit((1 << 33) - 1))
    return rows.withColumn("p", part).join(F.broadcast(begin), "p").select("word", wid.alias("wid")), int(before[-1])


def _fill(column: pa.ChunkedArray, t: int) -> np.ndarray:
    return np.concatenate([c.flatten().to_numpy(zero_copy_only=False) for c in column.chunks] or [np.zeros(0)]).reshape(-1, t)


def _sums(sums: np.ndarray, t: int, below: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Any numbers as rows of ``t`` with keys from ``below`` - 1 down."""
    n = -(-sums.size // t)
    return below - 1 - np.arange(n), np.concatenate([sums, np.zeros(n * t - sums.size)]).reshape(n, t)


def _collected(rows: DataFrame, size: int, below: int = 0) -> np.ndarray:
    """The numbers that ``_sums`` made rows of, added over tasks."""
    got = rows.where((F.col("key") < below) & (F.col("key") >= below - size)).collect()
    t = len(got[0][1])
    out = np.zeros((-(-size // t), t))
    for key, v in got:
        if below - 1 - key < len(out):
            out[below - 1 - key] += v
    return out.ravel()[:size]


def _noted(rows: DataFrame, t: int, weights: Callable, old: np.ndarray | None = None) -> tuple[DataFrame, np.ndarray]:
    """``key, e`` by ``weights(e, y)``, written once, and sums over words: weights by tag, their logs, permitted words, and what the old model gives ``y``.

    Keys below zero pass as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stats = np.zeros((4, t))
        for b in batches:
            key = b.column("key").to_numpy()
            e, y = (_fill(pa.chunked_array([b.column(c)]), t) for c in ("e", "y"))
            word = key >= 0
            out = np.where(word[:, None], weights(e, y), y)
            new = out[word]
            stats[:3] += new.sum(axis=0), np.where(new > 0, log0(new), 0).sum(axis=0), (new > 0).sum(axis=0)
            if old is not None:
                stats[3] += np.where(y > 0, y * log0(e / old), 0)[word].sum(axis=0)
            yield pa.RecordBatch.from_arrays([b.column("key"), lists(out)], ["key", "e"])
        key, sums = _sums(stats.ravel(), t, _STATS)
        yield pa.RecordBatch.from_arrays([pa.array(key), lists(sums)], ["key", "e"])

    none = F.array(*[F.lit(0.0)] * t)
    rows = rows.select("key", F.coalesce("e", none).alias("e"), F.coalesce("y", none).alias("y"))
    made = settle(rows.mapInArrow(run, "key long, e array<double>"), arrow_rows=10_000)
    return made, _collected(made, 4 * t, _STATS).reshape(4, t)


def _model(words: DataFrame, unknown: int, tags: list[str], trans: np.ndarray, made: DataFrame, stats: np.ndarray) -> Model:
    norm = np.maximum(stats[0], 1e-300)
    trans = trans.copy()
    trans[-1, -1] = 0
    return Model(words, unknown, tags, trans / trans.sum(axis=1, keepdims=True), made, norm, float((stats[1] - stats[2] * np.log(norm)).sum()))


def init_model(words: DataFrame, tags: list[str], dictionary: DataFrame, seed: int = 0, jitter: float = 0.1) -> Model:
    """The ``uniform`` start of ``init_hmm`` over ``words`` and, after them, the unknown symbol, whose tags are free: the same numbers, drawn by tasks.

    A task sets the generator forward to where its words' draws begin.
    """
    spark, t = words.sparkSession, len(tags)
    numbered, v = in_order(words)
    numbered = settle(numbered)

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            wid = b.column("wid").to_numpy()
            u = np.zeros((len(wid), t))
            cuts = np.flatnonzero(np.diff(wid, prepend=-9) != 1)
            for i, j in zip(cuts, [*cuts[1:], len(wid)], strict=True):
                for k in range(t):
                    place = np.random.PCG64(seed).advance((t + 1) ** 2 + k * (v + 1) + int(wid[i]))
                    u[i:j, k] = 1 + jitter * np.random.Generator(place).random(j - i)
            yield pa.RecordBatch.from_arrays([b.column("word"), b.column("wid"), lists(u)], ["word", "key", "u"])

    every = numbered.unionByName(spark.createDataFrame([(UNKNOWN, v)], "word string, wid long"))
    drawn = every.mapInArrow(draw, "word string, key long, u array<double>").join(dictionary.select("word", "tags"), "word", "left")
    each = [F.when(F.col("tags").isNull() | F.array_contains("tags", k), F.col("u")[i]).otherwise(0.0) for i, k in enumerate(tags)]
    made, stats = _noted(drawn.select("key", F.array(*each).alias("e"), F.lit(None).cast("array<double>").alias("y")), t, lambda e, y: e)
    return _model(numbered, v, tags, 1 + jitter * np.random.default_rng(seed).random((t + 1, t + 1)), made, stats)


def stepped(model: Model, x: np.ndarray, y: DataFrame, sentences: float, prior: float, old: bool = False) -> tuple[Model, DataFrame, np.ndarray]:
    """The model of expected counts (``y(key, y)`` of emissions) plus pseudocounts on what is permitted; the table written, and its sums over words."""
    rows = model.emis.where("key >= 0").join(y, "key", "full")
    made, stats = _noted(rows, len(model.tags), lambda e, y: np.where(e > 0, sentences * y + prior, 0), model.norm if old else None)
    return _model(model.words, model.unknown, model.tags, sentences * x + prior, made, stats), made, stats


def _added(rows: DataFrame, t: int) -> DataFrame:
    """``key, y``: arrays of ``t`` added by key."""
    return rows.groupBy("key").agg(*(F.sum(F.col("v")[i]).alias(f"x{i}") for i in range(t))).select("key", F.array(*(f"x{i}" for i in range(t))).alias("y"))


def _served(parts: Parts, values: DataFrame, run: Callable, schema: str, needs: DataFrame | None = None) -> DataFrame:
    """``run(part, slots)`` for each part and the rows ``slot, key, v`` of ``values(key, v)`` that it named."""
    got = (parts.needs if needs is None else needs).join(values, "key").select("part", "slot", "key", "v")
    return parts.rows.repartition(parts.number, "part").groupBy("part").cogroup(got.repartition(parts.number, "part").groupBy("part")).applyInArrow(run, schema)


def _slots(got: pa.Table, size: int, t: int) -> tuple[np.ndarray, np.ndarray]:
    """A part's list as a matrix and the places that were served."""
    out, at = np.zeros((size, t)), got.column("slot").to_numpy()
    out[at] = _fill(got.column("v"), t)
    return out, at


def _number(spark: SparkSession, items: int, most: int, least: int) -> int:
    return max(1, -(-items // most), min(spark.sparkContext.defaultParallelism, -(-items // least)))


# -- sentences


def pack_sentences(s: DataFrame, model: Model, most: int = 500_000) -> Parts:
    """``s(seq_id, words, mult)`` in parts of about ``most`` words; words that the model lacks are its unknown symbol."""
    spark = s.sparkSession
    tokens = s.agg(F.sum(F.size("words"))).first()[0] or 0
    n = _number(spark, tokens, most, 10_000)
    labels = deal(spark, n)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if len(b)]
        if not held:
            return
        table = pa.Table.from_batches(held)
        column = table.column("words").combine_chunks()
        coded = column.flatten().dictionary_encode()
        sizes = column.value_lengths().to_numpy().astype(np.int32)
        row = [labels[TaskContext.get().partitionId()], coded.indices.to_numpy().astype(np.int32).tobytes(), sizes.tobytes(), table.column("mult").to_numpy().astype(float).tobytes(), table.column("seq_id").to_numpy().tobytes(), coded.dictionary.to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip(row, made, strict=True)], schema=made)

    made = pa.schema([("part", pa.int64()), ("flat", pa.binary()), ("sizes", pa.binary()), ("mult", pa.binary()), ("ids", pa.binary()), ("vocabulary", pa.list_(pa.string()))])
    rows = s.where(F.size("words") > 0).select(F.col("seq_id").cast("long").alias("seq_id"), "words", F.col("mult").cast("long").alias("mult")).repartition(n, "seq_id")
    rows = settle(rows.mapInArrow(pack, "part long, flat binary, sizes binary, mult binary, ids binary, vocabulary array<string>"), arrow_rows=10_000)
    named = rows.select("part", F.posexplode("vocabulary").alias("slot", "word")).join(model.words, "word", "left")
    packed = rows.drop("vocabulary")
    packed.settled_at = rows.settled_at
    return Parts(packed, settle(named.select("part", "slot", F.coalesce("wid", F.lit(model.unknown)).alias("key"))), n)


def _sentences(part: pa.Table, most: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Places, words and weights of equally long sentences of a part."""
    flat, sizes = (np.frombuffer(part.column(c)[0].as_buffer(), np.int32) for c in ("flat", "sizes"))
    weight, ends = np.frombuffer(part.column("mult")[0].as_buffer()), np.concatenate([[0], np.cumsum(sizes, dtype=np.int64)])
    for at in groups_of(sizes, most):
        yield at, flat[ends[at][:, None] + np.arange(sizes[at[0]])[None, :]], weight[at]


def _counted(trans: np.ndarray, norm: np.ndarray) -> Callable:
    """Likelihood, transition counts and emission counts of a part's sentences."""
    t = len(norm)

    def run(part: pa.Table, got: pa.Table) -> pa.Table:
        if not len(part):
            return pa.table({"key": pa.array([], pa.int64()), "v": pa.array([], pa.list_(pa.float64()))})
        emis, at = _slots(got, len(got), t)
        keys = np.zeros(len(got), np.int64)
        keys[at] = got.column("key").to_numpy()
        emis, total, x, y = (emis / norm).T, 0.0, np.zeros((t + 1, t + 1)), np.zeros((len(got), t))
        for _, w, weight in _sentences(part, 100_000):
            score, c, post = forward_backward(trans, emis, w, weight)
            total += float(score @ weight)
            x += c
            post *= weight[:, None, None]
            add_rows(y, w.ravel(), post.reshape(-1, t))
        own, sums = _sums(np.concatenate([[total], x.ravel()]), t)
        return pa.table({"key": np.concatenate([keys, own]), "v": lists(np.concatenate([y, sums]))})

    return run


def sentence_em(parts: Parts, model: Model, iters: int = 10, prior: float = 0.1, each: Callable | None = None) -> tuple[Model, list[dict]]:
    """EM on packed sentences; a log row an iteration with the likelihood before its step.  ``each`` gets an iteration's number and model."""
    t, log = len(model.tags), []
    for i in range(iters):
        began = time.time()
        counts = _added(_served(parts, model.emis.where("key >= 0").withColumnRenamed("e", "v"), _counted(model.trans, model.norm), "key long, v array<double>"), t)
        before = model.log_prior(prior)
        # Transitions are known when the table is written; its own weights do not depend on them.
        new, made, _ = stepped(model, np.ones((t + 1, t + 1)), counts, 1.0, prior)
        got = _collected(made, 1 + (t + 1) ** 2)
        x = got[1:].reshape(t + 1, t + 1) + prior
        x[-1, -1] = 0
        new.trans = x / x.sum(axis=1, keepdims=True)
        if i:
            discard(model.emis)
        model = new
        log.append({"iteration": i, "loglik": float(got[0]), "map": float(got[0]) + before, "seconds": time.time() - began})
        if each:
            each(i, model)
    return model, log


def read(parts: Parts, model: Model) -> DataFrame:
    """``seq_id, loglik, tags``: the log-likelihood and best path of every packed sentence, written once."""
    t, trans, norm, names = len(model.tags), model.trans, model.norm, pa.array(model.tags)

    def run(part: pa.Table, got: pa.Table) -> pa.Table:
        if not len(part):
            return pa.table({"seq_id": pa.array([], pa.int64()), "loglik": pa.array([], pa.float64()), "tags": pa.array([], pa.list_(pa.string()))})
        emis = (_slots(got, len(got), t)[0] / norm).T
        ids = np.frombuffer(part.column("ids")[0].as_buffer(), np.int64)
        key, score, size, path = [], [], [], []
        for at, w, weight in _sentences(part, 50_000):
            key.append(ids[at])
            score.append(forward_backward(trans, emis, w, weight)[0])
            size.append(np.full(len(at), w.shape[1]))
            path.append(viterbi(trans, emis, w)[0].ravel())
        ends = np.concatenate([[0], np.cumsum(np.concatenate(size))]).astype(np.int32)
        return pa.table({"seq_id": np.concatenate(key), "loglik": np.concatenate(score), "tags": pa.ListArray.from_arrays(pa.array(ends), names.take(pa.array(np.concatenate(path))))})

    return settle(_served(parts, model.emis.where("key >= 0").withColumnRenamed("e", "v"), run, "seq_id long, loglik double, tags array<string>"), arrow_rows=10_000)


# -- arcs


@dataclass
class Machine:
    tables: distributed.Tables
    parts: Parts


def pack_arcs(lm: LanguageModel, model: Model, most: int = 250_000) -> Machine:
    """The automaton's states as tables, and its arcs in parts of about ``most`` alone; histories that end alike are neighbours, since they share words and targets."""
    tables = distributed.prepare(lm)
    spark = lm.arcs.sparkSession
    n = _number(spark, tables.arcs.count(), most, 10_000)
    labels = deal(spark, n)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if len(b)]
        if not held:
            return
        table = pa.Table.from_batches(held)
        keys, places = [], []
        for kind, c in ((_PAST, "src"), (_FUTURE, "dst"), (_WORD, "wid")):
            own, at = np.unique(table.column(c).to_numpy(), return_inverse=True)
            places.append((at + sum(map(len, keys))).astype(np.int32).tobytes())
            keys.append(own * 3 + kind)
        row = [labels[TaskContext.get().partitionId()], *places, *(table.column(c).to_numpy().tobytes() for c in ("k", "mass")), np.concatenate(keys)]
        yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip(row, made, strict=True)], schema=made)

    made = pa.schema([("part", pa.int64()), *((c, pa.binary()) for c in ("src", "dst", "wid", "k", "mass")), ("keys", pa.list_(pa.int64()))])
    back = F.array_join(F.reverse(F.split("hist", " ")), " ")
    rows = tables.arcs.join(model.words, "word").select("src", "dst", "wid", "k", "mass", back.alias("back")).repartitionByRange(n, "back", "wid").drop("back")
    rows = settle(rows.mapInArrow(pack, "part long, src binary, dst binary, wid binary, k binary, mass binary, keys array<long>"), arrow_rows=10_000)
    # From here on the arcs are in their parts.
    discard(tables.arcs)
    return Machine(tables, Parts(rows, settle(rows.select("part", F.posexplode("keys").alias("slot", "key"))), n))


def _pass(machine: Machine, model: Model, pots: DataFrame | None, block: int = 50_000) -> DataFrame:
    """``key, y``: flows of every arc's best tags by state and word, written once; the key -1 has the entropy."""
    t, norm = len(model.tags), model.norm
    said = model.emis.where("key >= 0").select((F.col("key") * 3 + _WORD).alias("key"), F.col("e").alias("v"))
    needs = machine.parts.needs.where(F.col("key") % 3 == _WORD) if pots is None else None
    if pots is not None:
        both = F.array(*(F.struct((F.col("sid") * 3 + kind).alias("key"), F.col(c).alias("v")) for kind, c in ((_PAST, "past"), (_FUTURE, "future"))))
        said = said.unionByName(pots.select(F.explode(both).alias("x")).select("x.key", "x.v"))

    def run(part: pa.Table, got: pa.Table) -> pa.Table:
        if not len(part):
            return pa.table({"key": pa.array([], pa.int64()), "v": pa.array([], pa.list_(pa.float64()))})
        keys = part.column("keys").combine_chunks().flatten().to_numpy()
        rows, _ = _slots(got, len(keys), t)
        word = keys % 3 == _WORD
        rows[word] = np.where(rows[word] > 0, log0(rows[word] / norm), -1e3)
        src, dst, wid = (np.frombuffer(part.column(c)[0].as_buffer(), np.int32) for c in ("src", "dst", "wid"))
        k, mass = (np.frombuffer(part.column(c)[0].as_buffer())[:, None] for c in ("k", "mass"))
        out, entropy = np.zeros((len(keys), t)), 0.0
        for i in range(0, len(src), block):
            at = slice(i, i + block)
            phi = softmax(rows[src[at]] + rows[wid[at]] + rows[dst[at]], rows[wid[at]] > -600)
            entropy -= float((mass[at] * phi * log0(phi)).sum())
            add_rows(out, src[at], k[at] * phi)
            add_rows(out, dst[at], mass[at] * phi)
            add_rows(out, wid[at], mass[at] * phi)
        own, sums = _sums(np.array([entropy]), t)
        return pa.table({"key": np.concatenate([keys, own]), "v": lists(np.concatenate([out, sums]))})

    return settle(_added(_served(machine.parts, said, run, "key long, v array<double>", needs), t), arrow_rows=10_000)


def _flows(machine: Machine, sums: DataFrame, t: int) -> DataFrame:
    kind = lambda k: sums.where((F.col("key") >= 0) & (F.col("key") % 3 == k)).withColumn("sid", F.expr("key div 3"))
    go = kind(_PAST).select("sid", *(F.col("y")[i].alias(f"x{i}") for i in range(t)))
    return settle(distributed.closed_flows(machine.tables, kind(_FUTURE).select("sid", F.col("y").alias("v")), go, t))


def variational_em(machine: Machine, model: Model, sentences: float, iters: int = 5, prior: float = 0.1, each: Callable | None = None) -> tuple[Model, list[dict]]:
    """Training on packed arcs from ``model``: the model and a log row an iteration.  ``each`` gets an iteration's number and model."""
    t, log = len(model.tags), []
    # The first distributions follow the emissions alone.
    sums = _pass(machine, model, None)
    flows = _flows(machine, sums, t)
    discard(sums)
    for i in range(iters):
        began, lt = time.time(), log0(model.trans)
        sums = _pass(machine, model, distributed.potentials(flows, lt))
        discard(flows)
        flows = _flows(machine, sums, t)
        x = distributed.outer(flows, t + 1)
        entropy = float(_collected(sums, 1)[0])
        word = sums.where((F.col("key") >= 0) & (F.col("key") % 3 == _WORD)).select(F.expr("key div 3").alias("key"), "y")
        new, _, stats = stepped(model, x, word, sentences, prior, old=True)
        discard(sums)
        transition, emission = float((x * lt)[x > 0].sum()), float(stats[3].sum())
        row = {"iteration": i, "bound": transition + emission + entropy, "transition": transition, "emission": emission, "entropy": entropy}
        log.append(row | {"map": sentences * row["bound"] + model.log_prior(prior)})
        if i:
            discard(model.emis)
        model = new
        log[-1]["seconds"] = time.time() - began
        if each:
            each(i, model)
    discard(flows)
    return model, log
