"""Ordinary EM over sentences, the baseline: forward-backward on every sentence's lattice."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import forward_backward, log0, viterbi
from ..sources.corpus import UNKNOWN
from ..sources.storage import discard, settle
from .hmm import Hmm, log_prior, m_step


_MOST_WORDS = 2_000_000


def _looked_up(hmm: Hmm) -> tuple[dict[str, int], int]:
    """Places of the model's words, and that of any other word: its unknown symbol, or the place after all words if it has none."""
    index = hmm.index
    if len(index) > _MOST_WORDS:
        raise ValueError("vocabulary too large to broadcast: cut it with vocab(min_count) first")
    return index, index.get(UNKNOWN, len(index))


def _emissions(hmm: Hmm) -> np.ndarray:
    """Emissions with one more column for words that the model lacks: every tag emits them alike, at its least emission."""
    least = np.where(hmm.emis > 0, hmm.emis, np.inf).min(axis=1, keepdims=True)
    return np.concatenate([hmm.emis, np.where(np.isfinite(least), least, 1.0).min() * np.ones_like(least)], axis=1)


def encoded(s: DataFrame, hmm: Hmm) -> DataFrame:
    """Sentences as integer arrays ``wids`` of the model's words.

    The vocabulary is a driver-side list, so the map travels as a broadcast of checked size.
    """
    index, other = _looked_up(hmm)
    box = s.sparkSession.sparkContext.broadcast(index)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = [[box.value.get(w, other) for w in ws] for ws in b.column("words").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.list_(pa.int32())), b.column("mult")], ["wids", "mult"])

    return s.select("words", "mult").where(F.size("words") > 0).mapInArrow(encode, "wids array<int>, mult long")


def groups_of(sizes: np.ndarray, most: int = 200_000) -> Iterator[np.ndarray]:
    """Places of equally long sentences that have words, in blocks of bounded size."""
    for length in np.unique(sizes[sizes > 0]):
        at = np.flatnonzero(sizes == length)
        step = max(1, most // int(length))
        for i in range(0, len(at), step):
            yield at[i : i + step]


def e_step(data: DataFrame, hmm: Hmm, hard: bool = False, block: int = 4096) -> tuple[float, np.ndarray, np.ndarray]:
    """Log-likelihood, transition counts and emission counts over all sentences.

    Each task sums its own counts; emission counts are summed over tasks by blocks of words before
    the driver gets them, so what it gets is one model, however many tasks there are.
    """
    t, v = hmm.emis.shape[0], hmm.emis.shape[1] + 1
    box = data.sparkSession.sparkContext.broadcast((hmm.trans, _emissions(hmm)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trans, emis = box.value
        total, x, y = 0.0, np.zeros((t + 1, t + 1)), np.zeros((v, t))
        for b in batches:
            column = b.column("wids")
            flat, ends = column.flatten().to_numpy(), np.concatenate([[0], np.cumsum(column.value_lengths().to_numpy())])
            weight = b.column("mult").to_numpy().astype(float)
            for at in groups_of(np.diff(ends)):
                w = flat[ends[at][:, None] + np.arange(ends[at[0] + 1] - ends[at[0]])[None, :]]
                score, c, post = forward_backward(trans, emis, w, weight[at], hard)
                total += float(score @ weight[at])
                x += c
                post *= weight[at][:, None, None]
                # Work in proportion to the words at hand, however many the model has.
                add_rows(y, w.ravel(), post.reshape(-1, t))
        yield from sent([(-1, np.concatenate([[total], x.ravel()])[:, None]), *((i, y[i : i + block]) for i in range(0, v, block))])

    total, x, y = 0.0, np.zeros((t + 1, t + 1)), np.zeros((v, t))
    sizes = lambda key: (1 + (t + 1) ** 2, 1) if key < 0 else (min(block, v - key), t)
    for r in add_up_rows(data.mapInArrow(run, "key long, sums binary"), sizes).collect():
        got = np.frombuffer(r.sums).reshape(sizes(r.key))
        if r.key < 0:
            total, x = float(got[0, 0]), got[1:].reshape(t + 1, t + 1)
        else:
            y[r.key : r.key + block] = got
    box.unpersist()
    # Words that the model lacks have no place to learn in.
    return total, x, y[:-1].T


def add_rows(y: np.ndarray, at: np.ndarray, rows: np.ndarray) -> None:
    """Adds ``rows`` to the rows of ``y`` at places that may repeat."""
    order = np.argsort(at, kind="stable")
    at = at[order]
    first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    y[at[first]] += np.add.reduceat(rows[order], first, axis=0)


def sent(blocks: Iterable[tuple[int, np.ndarray]], most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """``key, sums``: the rows of each block that are not all zero, as their number, their places and their values, in batches of about ``most`` bytes."""
    keys, rows, held = [], [], 0

    def batch() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(rows, pa.binary())], ["key", "sums"])

    for key, x in blocks:
        at = np.flatnonzero(x.any(axis=1))
        if len(at) or key < 0:
            keys.append(key)
            rows.append(np.int64(len(at)).tobytes() + at.astype(np.int64).tobytes() + x[at].tobytes())
            held += len(rows[-1])
        if held > most:
            yield batch()
            keys, rows, held = [], [], 0
    yield batch()


def add_up_rows(parts: DataFrame, sizes: Callable[[int], tuple[int, int]]) -> DataFrame:
    """``key, sums`` with what tasks ``sent`` for each key added in a whole block of the size that ``sizes`` gives: one row a key."""

    def add(table: pa.Table) -> pa.Table:
        key = table.column("key")[0].as_py()
        out = np.zeros(sizes(key))
        for v in table.sort_by([("sums", "ascending")]).column("sums"):
            got = v.as_buffer()
            n = int(np.frombuffer(got, np.int64, 1)[0])
            out[np.frombuffer(got, np.int64, n, 8)] += np.frombuffer(got, np.float64, -1, 8 * (n + 1)).reshape(n, out.shape[1])
        return pa.table({"key": table.column("key")[:1], "sums": pa.array([out.tobytes()], pa.binary())})

    return parts.groupBy("key").applyInArrow(add, "key long, sums binary")


def add_up(parts: DataFrame) -> DataFrame:
    """``key, sums`` with the vectors of each key added: one row a key, at most one part a task and key before."""

    def add(table: pa.Table) -> pa.Table:
        rows = table.sort_by([("sums", "ascending")]).column("sums")
        out = sum(np.frombuffer(v.as_buffer()) for v in rows)
        return pa.table({"key": table.column("key")[:1], "sums": pa.array([np.ascontiguousarray(out).tobytes()], pa.binary())})

    return parts.groupBy("key").applyInArrow(add, "key long, sums binary")


def sentence_em(s: DataFrame, hmm: Hmm, iters: int = 10, prior: float = 0.1, hard: bool = False, each: Callable | None = None) -> tuple[Hmm, list[dict]]:
    """EM (or hard EM) on sentences; a log row an iteration with the likelihood before its step.

    ``each`` is called after an iteration with its number and the model.
    """
    data = encoded(s, hmm).persist()
    data.count()
    log = []
    for i in range(iters):
        began = time.time()
        score, x, y = e_step(data, hmm, hard)
        log.append({"iteration": i, "loglik": score, "map": score + log_prior(hmm, prior, prior), "seconds": 0.0})
        hmm = m_step(hmm, x, y, prior, prior)
        log[-1]["seconds"] = time.time() - began
        if each:
            each(i, hmm)
    data.unpersist()
    return hmm, log


def _places(words: list[list[str]], index: dict[str, int], other: int) -> tuple[list[list[int]], np.ndarray]:
    wids = [[index.get(w, other) for w in ws] for ws in words]
    return wids, np.array([len(w) for w in wids], np.int64)


def loglik(s: DataFrame, hmm: Hmm) -> DataFrame:
    """``seq_id, words, loglik`` for every sentence.

    Words that the model lacks are its unknown symbol; a model without one gives them the least emission of all.
    """
    index, other = _looked_up(hmm)
    box = s.sparkSession.sparkContext.broadcast((hmm.trans, _emissions(hmm), index))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trans, emis, index = box.value
        for b in batches:
            wids, sizes = _places(b.column("words").to_pylist(), index, other)
            out = np.zeros(len(wids))
            for at in groups_of(sizes):
                out[at] = forward_backward(trans, emis, np.array([wids[i] for i in at]), np.ones(len(at)))[0]
            yield pa.RecordBatch.from_arrays([b.column("seq_id"), pa.array(sizes, pa.int32()), pa.array(out)], ["seq_id", "words", "loglik"])

    return s.select("seq_id", "words").mapInArrow(run, "seq_id long, words int, loglik double")


def objectives(s: DataFrame, hmm: Hmm) -> dict[str, float]:
    """``expectation_of_log`` and ``log_of_expectation`` over all sentences, each one path of a union with an even share.

    The paths of a union are disjoint, so its expected probability is the mean of the sentences' own; the driver gets
    two rows.  Probabilities are summed relative to the largest, since those of long sentences underflow.
    """
    rows = settle(loglik(s, hmm))
    top = rows.agg(F.max("loglik")).first()[0]
    if top is None:
        raise ValueError("no sentences: their likelihood has no mean")
    got = rows.agg(F.avg("loglik").alias("log"), F.avg(F.exp(F.col("loglik") - F.lit(top))).alias("share")).first()
    discard(rows)
    return {"expectation_of_log": got.log, "log_of_expectation": top + float(np.log(got.share))}


def tag(s: DataFrame, hmm: Hmm, how: str = "viterbi") -> DataFrame:
    """``seq_id, pos, word, tag``: tags by the best path or, with ``posterior``, the best tag of each position."""
    index, other = _looked_up(hmm)
    box, names = s.sparkSession.sparkContext.broadcast((hmm.trans, _emissions(hmm), index)), hmm.tags

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trans, emis, index = box.value
        for b in batches:
            words = b.column("words").to_pylist()
            wids, sizes = _places(words, index, other)
            tags: list = [[] for _ in wids]
            for at in groups_of(sizes):
                w = np.array([wids[i] for i in at])
                best = viterbi(trans, emis, w)[0] if how == "viterbi" else forward_backward(trans, emis, w, np.ones(len(at)))[2].argmax(axis=2)
                for i, row in zip(at, best, strict=True):
                    tags[i] = [names[k] for k in row]
            yield pa.RecordBatch.from_arrays([b.column("seq_id"), pa.array(words, pa.list_(pa.string())), pa.array(tags, pa.list_(pa.string()))], ["seq_id", "words", "tags"])

    rows = s.select("seq_id", "words").mapInArrow(run, "seq_id long, words array<string>, tags array<string>")
    return rows.select("seq_id", F.posexplode(F.arrays_zip("words", "tags")).alias("pos", "x")).select("seq_id", "pos", F.col("x.words").alias("word"), F.col("x.tags").alias("tag"))


def loglik_sql(s: DataFrame, hmm: Hmm, most_values: int = 10_000) -> DataFrame:
    """``seq_id, words, loglik`` by SQL functions alone: a fold over the words of each row, for models of few tags and words."""
    t = len(hmm.tags)
    if t * len(hmm.words) > most_values:
        raise ValueError("too many tags and words for literals: use loglik")
    quote = lambda w: "'" + w.replace("\\", "\\\\").replace("'", "\\'") + "'"
    emitted = _emissions(hmm)
    table = "map(" + ", ".join(f"{quote(w)}, array({', '.join(repr(float(x)) + 'D' for x in emitted[:, j])})" for j, w in enumerate(hmm.words)) + ")"
    other = hmm.index.get(UNKNOWN, len(hmm.words))
    missing = f"array({', '.join(repr(float(x)) + 'D' for x in emitted[:, other])})"
    number = lambda x: f"{float(x)!r}D"
    begun = ", ".join(f"{number(hmm.trans[t, j])} * e[{j}]" for j in range(t))
    moved = ", ".join(f"({' + '.join(f'a.v[{i}] * {number(hmm.trans[i, j])}' for i in range(t))}) * e[{j}]" for j in range(t))
    # The vector is scaled to one after each word; what was taken out adds up in ``l``.
    scaled = "transform(array(aggregate(n, 0D, (x, y) -> x + y)), z -> named_struct('v', transform(n, y -> y / z), 'l', a.l + ln(z)))[0]"
    step = f"transform(array(if(size(a.v) = 0, array({begun}), array({moved}))), n -> {scaled})[0]"
    fold = f"aggregate(transform(words, w -> coalesce(element_at(m, w), {missing})), named_struct('v', cast(array() as array<double>), 'l', 0D), (a, e) -> {step})"
    end = " + ".join(f"f.v[{i}] * {number(hmm.trans[i, t])}" for i in range(t))
    rows = s.select("seq_id", "words", F.expr(table).alias("m")).select("seq_id", F.size("words").alias("words"), F.expr(fold).alias("f"))
    return rows.select("seq_id", "words", F.expr(f"if(words = 0, 0D, f.l + ln({end}))").alias("loglik"))


def concatenated_counts(s: DataFrame, hmm: Hmm, chains: int = 1) -> tuple[float, np.ndarray, np.ndarray]:
    """What ``e_step`` gives, with the corpus seen as a few long strings in place of many sentences.

    Sentences follow one another with a boundary mark between; the mark's own state ends one sentence
    and begins the next, so the model's transition table is that of the chain as it stands.
    A chain is held by one task: for small corpora, or many chains.
    """
    t = hmm.emis.shape[0]
    wide = np.zeros((t + 2, t + 2))
    wide[: t + 1, : t + 1] = hmm.trans
    wide[t + 1, t] = wide[t, t + 1] = 1
    said = np.zeros((t + 1, len(hmm.words) + 2))
    said[:t, :-1], said[t, -1] = _emissions(hmm), 1
    mark = said.shape[1] - 1
    rows = encoded(s, hmm).select(F.explode(F.expr("array_repeat(wids, cast(mult as int))")).alias("w"))
    rows = rows.select(F.expr(f"pmod(xxhash64(w), {chains})").alias("key"), F.concat("w", F.array(F.lit(mark))).alias("w"))

    def chain(table: pa.Table) -> pa.Table:
        w = np.concatenate([[mark], *(np.array(x) for x in table.column("w").to_pylist())])
        score, counts, post = forward_backward(wide, said, w[None, :], np.ones(1))
        y = np.zeros((mark, t))
        keep = w != mark
        np.add.at(y, w[keep], post[0][keep][:, :t])
        return pa.table({"key": pa.array([0, 1], pa.int64()), "sums": pa.array([np.concatenate([score, counts[: t + 1, : t + 1].ravel()]).tobytes(), y.tobytes()], pa.binary())})

    got = {r.key: np.frombuffer(r.sums) for r in add_up(rows.groupBy("key").applyInArrow(chain, "key long, sums binary")).collect()}
    return float(got[0][0]), got[0][1:].reshape(t + 1, t + 1), got[1].reshape(mark, t)[:-1].T


def sentence_bounds(s: DataFrame, hmm: Hmm, guess: Hmm) -> DataFrame:
    """``seq_id, bound, exact``: each sentence's own lower bound under the tags that ``guess`` infers for it, and its log-likelihood under ``hmm``.

    The tag distribution of a sentence is the posterior of ``guess``, a chain; where both models are the same the bound is tight.
    """
    index, other = _looked_up(hmm)
    box = s.sparkSession.sparkContext.broadcast((hmm.trans, _emissions(hmm), guess.trans, _emissions(guess), index))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trans, emis, trans_q, emis_q, index = box.value
        for b in batches:
            wids, sizes = _places(b.column("words").to_pylist(), index, other)
            bound, exact = np.zeros(len(wids)), np.zeros(len(wids))
            for at in groups_of(sizes):
                for i in at:
                    w = np.array([wids[i]])
                    exact[i] = forward_backward(trans, emis, w, np.ones(1))[0][0]
                    score, counts, post = forward_backward(trans_q, emis_q, w, np.ones(1))
                    # E[log p] - E[log q] with log q = log guess(words, tags) - log guess(words).
                    moves = float((counts * (log0(trans) - log0(trans_q)))[counts > 0].sum())
                    tags = post[0].T
                    said = float((tags * (log0(emis[:, w[0]]) - log0(emis_q[:, w[0]])))[tags > 0].sum())
                    bound[i] = moves + said + score[0]
            yield pa.RecordBatch.from_arrays([b.column("seq_id"), pa.array(bound), pa.array(exact)], ["seq_id", "bound", "exact"])

    return s.select("seq_id", "words").mapInArrow(run, "seq_id long, bound double, exact double")
