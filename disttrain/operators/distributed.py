"""Variational EM on tables: an iteration is a constant number of shuffles, however long the corpus.

States carry two short arrays, forward mass by last tag and next tag by own arcs.  Backing
off is settled by a closure table of at most ``order - 1`` rows a state.  The driver
gets one tags-by-tags matrix, one row of tag totals and the entropy an iteration.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import log0, project_simplex, softmax
from ..sources.corpus import START, STOP
from ..sources.storage import discard, settle
from .automaton import backoff_closure, closed_forward_mass, forward_mass
from .lm import LanguageModel

_MOST_TAGS = 40


def _sums(column: str, weight: str, n: int) -> list:
    """One sum for each place of an array, which stays in generated code for few tags."""
    return [F.sum(F.col(weight) * F.col(column)[i]).alias(f"x{i}") for i in range(n)]


def _array(n: int, name: str):
    return F.array(*(F.coalesce(F.col(f"x{i}"), F.lit(0.0)) for i in range(n))).alias(name)


def lists(x: np.ndarray) -> pa.ListArray:
    """The rows of a matrix as lists."""
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(np.ascontiguousarray(x, float).ravel()))


def _rows(batch: pa.RecordBatch, name: str) -> np.ndarray:
    column = batch.column(name)
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)


@dataclass
class Tables:
    """``arcs(src, dst, word, hist, k, mass)``, ``states(sid, alpha, stop)``, ``closure(sid, anc, kprod)``."""

    arcs: DataFrame
    states: DataFrame
    closure: DataFrame
    start: int


def prepare(lm: LanguageModel) -> Tables:
    """The automaton with integer states, written once, and its forward mass: known in closed form or relaxed once."""
    ids = settle(lm.states.select("hist", F.monotonically_increasing_id().alias("sid")))
    alpha = closed_forward_mass(lm) if lm.visits is not None else forward_mass(lm)[0]
    stop = lm.arcs.where(F.col("word") == STOP).select("hist", F.col("k").alias("stop"))
    states = settle(ids.join(alpha, "hist", "left").join(stop, "hist", "left").select("sid", F.coalesce("alpha", F.lit(0.0)).alias("alpha"), F.coalesce("stop", F.lit(0.0)).alias("stop")))
    arcs = lm.arcs.where("dest is not null").join(ids.withColumnRenamed("sid", "src"), "hist")
    arcs = arcs.join(ids.select(F.col("hist").alias("dest"), F.col("sid").alias("dst")), "dest").join(states.select(F.col("sid").alias("src"), "alpha"), "src")
    arcs = settle(arcs.select("src", "dst", "word", "hist", "k", (F.col("k") * F.col("alpha")).alias("mass")))
    closure = backoff_closure(lm).join(ids, "hist").select("sid", F.col("anc").alias("hist"), "kprod").join(ids.withColumnRenamed("sid", "anc"), "hist").select("sid", "anc", "kprod")
    return Tables(arcs, states, settle(closure), ids.where(F.col("hist") == START).first().sid)


def dictionary_emissions(arcs: DataFrame, tags: list[str], dictionary: DataFrame | None, jitter: float = 0.1, seed: int = 0) -> DataFrame:
    """``word, e``: emission start, even over permitted tags with a jitter from a hash; zero marks a forbidden tag."""
    words = arcs.select("word").distinct()
    if dictionary is not None:
        words = words.join(dictionary.select("word", "tags"), "word", "left")
    else:
        words = words.withColumn("tags", F.lit(None).cast("array<string>"))
    each = [F.when(F.col("tags").isNull() | F.array_contains("tags", k), 1 + jitter * F.expr(f"pmod(xxhash64(word, {i}, {seed}), 1000003)") / 1000003).otherwise(0.0) for i, k in enumerate(tags)]
    return words.select("word", F.array(*each).alias("e"))


def tag_flows(tables: Tables, phi: DataFrame, tags: int) -> DataFrame:
    """``sid, alpha, a, b, bt``: forward mass by last tag, next tag by own arcs, and that with backing off."""
    come = phi.groupBy(F.col("dst").alias("sid")).agg(*_sums("phi", "mass", tags)).select("sid", _array(tags, "v"))
    go = phi.groupBy(F.col("src").alias("sid")).agg(*_sums("phi", "k", tags))
    return closed_flows(tables, come, go, tags)


def closed_flows(tables: Tables, come: DataFrame, go: DataFrame, tags: int) -> DataFrame:
    """``sid, alpha, a, b, bt`` from what arcs bring, ``come(sid, v)``, and take, ``go(sid, x0, x1, ...)``."""
    a = tables.closure.join(come, "sid").groupBy(F.col("anc").alias("sid")).agg(*_sums("v", "kprod", tags)).select("sid", _array(tags, "a"))
    own = tables.states.join(go, "sid", "left").select("sid", "alpha", F.concat(_array(tags, "b"), F.array("stop")).alias("b"))
    up = tables.closure.join(own.select(F.col("sid").alias("anc"), "b"), "anc").groupBy("sid").agg(*_sums("b", "kprod", tags + 1)).select("sid", _array(tags + 1, "bt"))
    none = F.array(*[F.lit(0.0)] * tags)
    begin = F.when(F.col("sid") == tables.start, 1.0).otherwise(0.0)
    return own.join(a, "sid", "left").join(up, "sid").select("sid", "alpha", F.concat(F.coalesce("a", none), F.array(begin)).alias("a"), "b", "bt")


def potentials(flows: DataFrame, log_trans: np.ndarray) -> DataFrame:
    """``sid, past, future``: what a state's past and its future say of an arc's tag."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not len(b):
                continue
            a, bt = _rows(b, "a"), _rows(b, "bt")
            past = (a / np.maximum(b.column("alpha").to_numpy(), 1e-300)[:, None]) @ log_trans[:, :-1]
            future = bt @ log_trans[:-1].T
            yield pa.RecordBatch.from_arrays([b.column("sid"), lists(past), lists(future)], ["sid", "past", "future"])

    return flows.mapInArrow(run, "sid long, past array<double>, future array<double>")


def update_blocks(tables: Tables, flows: DataFrame, emis: DataFrame, trans: np.ndarray, max_tags: int | None = None, phi: DataFrame | None = None, how: str = "parallel", step: float = 1.0, damping: float = 0.0) -> DataFrame:
    """Every arc's tag distribution after one step from ``phi``.

    ``parallel`` puts each block at its best for the others as they were; ``softmax`` and ``projected``
    follow the gradient, scaled by the arc's mass, in logits or on the simplex.  ``damping`` keeps a share of ``phi``.
    """
    pots = settle(potentials(flows, log0(trans)))
    free = how == "parallel" and not damping
    arcs = tables.arcs if free else phi.withColumnRenamed("phi", "old")
    rows = arcs.join(pots.select(F.col("sid").alias("src"), "past"), "src").join(pots.select(F.col("sid").alias("dst"), "future"), "dst").join(emis, "word")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not len(b):
                continue
            e = _rows(b, "e")
            logit, old = _rows(b, "past") + log0(e) + _rows(b, "future"), None if free else _rows(b, "old")
            if how == "parallel":
                new = softmax(logit, e > 0)
            else:
                # A block's derivative over its mass, up to a constant of the block.
                slope = logit - log0(old)
                if how == "softmax":
                    new = softmax(log0(old) + step * old * (slope - (old * slope).sum(axis=1, keepdims=True)), e > 0)
                else:
                    new = project_simplex(old + step * np.where(old > 1e-12, slope, 0), e > 0)
            if max_tags:
                cut = np.zeros_like(new)
                top = np.argsort(-new, axis=1, kind="stable")[:, :max_tags]
                np.put_along_axis(cut, top, np.take_along_axis(new, top, 1), 1)
                new = cut / cut.sum(axis=1, keepdims=True)
            if damping:
                new = (1 - damping) * new + damping * old
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("src", "dst", "word", "hist", "k", "mass")), pa.array(list(new), pa.list_(pa.float64()))], ["src", "dst", "word", "hist", "k", "mass", "phi"])

    return rows.mapInArrow(run, "src long, dst long, word string, hist string, k double, mass double, phi array<double>")


def bound_parts(phi: DataFrame, flows: DataFrame, emis: DataFrame, trans: np.ndarray, sentences: float = 1.0, prior: float = 0.0) -> tuple[dict[str, float], np.ndarray, DataFrame, dict[str, float]]:
    """The lower bound a sentence and its parts at ``phi``, transition counts, ``y(word, y, e)`` with words' counts by tag, and sums over words."""
    t = len(trans) - 1
    x = outer(flows, t + 1)
    y = settle(phi.groupBy("word").agg(*_sums("phi", "mass", t)).select("word", _array(t, "y")).join(emis, "word"))
    each = range(t)
    fit = y.select(
        *(F.sum(F.col("y")[j]).alias(f"y{j}") for j in each),
        *(F.sum(F.when(F.col("e")[j] > 0, sentences * F.col("y")[j] + prior).otherwise(0.0)).alias(f"n{j}") for j in each),
        *(F.sum(F.when(F.col("y")[j] > 0, F.col("y")[j] * F.log(F.col("e")[j])).otherwise(0.0)).alias(f"l{j}") for j in each),
        *(F.sum(F.col("e")[j]).alias(f"e{j}") for j in each),
        *(F.sum(F.when(F.col("e")[j] > 0, F.log(F.col("e")[j])).otherwise(0.0)).alias(f"p{j}") for j in each),
        *(F.sum(F.when(F.col("e")[j] > 0, 1).otherwise(0)).alias(f"c{j}") for j in each),
    ).first().asDict()
    # Emissions may come unnormalised; their totals are in ``fit``.
    emission = sum(fit[f"l{j}"] - fit[f"y{j}"] * np.log(fit[f"e{j}"]) for j in each)
    entropy = -phi.agg(F.sum(F.col("mass") * F.expr("aggregate(phi, 0D, (s, p) -> s + if(p > 0, p * ln(p), 0D))"))).first()[0]
    transition = float((x * log0(trans))[x > 0].sum())
    moves = log0(trans).copy()
    moves[-1, -1] = 0
    log_prior = prior * (float(moves.sum()) + sum(fit[f"p{j}"] - fit[f"c{j}"] * np.log(fit[f"e{j}"]) for j in each))
    bound = transition + emission + entropy
    return {"bound": bound, "transition": transition, "emission": emission, "entropy": entropy, "map": sentences * bound + log_prior}, x, y, fit


def outer(flows: DataFrame, n: int) -> np.ndarray:
    """Sum over states of a times b: each task sends one matrix."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        x = np.zeros((n, n))
        for b in batches:
            if len(b):
                x += _rows(b, "a").T @ _rows(b, "b")
        yield pa.RecordBatch.from_arrays([pa.array([x.ravel()], pa.list_(pa.float64()))], ["x"])

    return sum((np.array(r.x) for r in flows.select("a", "b").mapInArrow(run, "x array<double>").collect()), np.zeros(n * n)).reshape(n, n)


def variational_em(
    lm: LanguageModel,
    tags: list[str],
    sentences: float,
    dictionary: DataFrame | None = None,
    iters: int = 5,
    prior: float = 0.1,
    max_tags: int | None = None,
    seed: int = 0,
    tables: Tables | None = None,
    each: Callable | None = None,
    how: str = "parallel",
    step: float = 1.0,
    damping: float = 0.0,
    guard: int = 0,
    tol: float = 0.0,
    start: tuple[np.ndarray, DataFrame] | None = None,
) -> tuple[np.ndarray, DataFrame, DataFrame, list[dict]]:
    """Transitions, ``emis(word, e)``, ``phi(src, dst, word, hist, k, mass, phi)`` and a log row an iteration.

    ``how`` is ``parallel`` or one of the ascents ``softmax`` and ``projected``.  ``guard`` halves a step that lowers the
    bound up to that many times and else stays where it was (always for the ascents, four times at least); training ends
    early where the bound moves by less than ``tol``.  ``start`` takes transitions and emissions of an earlier run.
    ``each`` is called after an iteration with its number, the transitions, ``emis`` and each tag's mass with pseudocounts.
    """
    t = len(tags)
    if t > _MOST_TAGS:
        raise ValueError(f"more than {_MOST_TAGS} tags: sums of arrays would leave generated code")
    tables = tables or prepare(lm)
    if start is None:
        rng = np.random.default_rng(seed)
        trans = 1 + 0.1 * rng.random((t + 1, t + 1))
        trans[-1, -1] = 0
        trans /= trans.sum(axis=1, keepdims=True)
        emis = settle(dictionary_emissions(tables.arcs, tags, dictionary, seed=seed))
    else:
        trans, emis = start[0], settle(start[1])
    norm = emis.agg(*(F.sum(F.col("e")[j]).alias(f"e{j}") for j in range(t))).first()
    emis = settle(emis.select("word", F.array(*(F.col("e")[j] / norm[j] for j in range(t))).alias("e")))
    total = F.expr("aggregate(e, 0D, (x, y) -> x + y)")
    phi = settle(tables.arcs.join(emis, "word").select(*tables.arcs.columns, F.transform("e", lambda x: x / total).alias("phi")))
    flows = settle(tag_flows(tables, phi, t))
    tries = max(guard, 4) if how != "parallel" else guard
    log: list[dict] = []
    for i in range(iters):
        began = time.time()
        now = bound_parts(phi, flows, emis, trans, sentences, prior)[0]["bound"] if tries else -np.inf
        size = step
        for tried in range(tries + 1):
            keep = damping if not tried or how != "parallel" else 1 - (1 - damping) / 2**tried
            new = settle(update_blocks(tables, flows, emis, trans, max_tags, phi, how, size, keep))
            # These flows give this iteration's counts and the next one's potentials.
            new_flows = settle(tag_flows(tables, new, t))
            part, x, y, fit = bound_parts(new, new_flows, emis, trans, sentences, prior)
            if part["bound"] >= now:
                break
            size /= 2
        if part["bound"] >= now:
            discard(phi, flows)
            phi, flows = new, new_flows
        else:
            part, x, y, fit = bound_parts(phi, flows, emis, trans, sentences, prior)
        log.append({"iteration": i} | part)
        trans = sentences * x + prior
        trans[-1, -1] = 0
        trans /= trans.sum(axis=1, keepdims=True)
        emis = settle(y.select("word", F.array(*(F.when(F.col("e")[j] > 0, (sentences * F.col("y")[j] + prior) / fit[f"n{j}"]).otherwise(0.0) for j in range(t))).alias("e")))
        log[-1]["seconds"] = time.time() - began
        if each:
            each(i, trans, emis, np.array([fit[f"n{j}"] for j in range(t)]))
        if i and tol and abs(log[-1]["bound"] - log[-2]["bound"]) < tol:
            break
    return trans, emis, phi, log
