"""Variational EM with the arcs on the executors and the states' short arrays on every one of them.

With one tag an arc, an arc's tag distribution follows from what its source state's past, its word and
its target state's future say.  These three tables of checked size are broadcast, as ordinary EM
broadcasts its model, and an iteration is one pass over the stored arcs: no join, and no distribution
is ever written.  Tasks add up their own flows and send them by blocks of states and words.
``distributed`` trains in joins where the tables exceed the bound.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import log0, softmax
from ..sources.corpus import START, STOP
from ..sources.storage import settle
from .automaton import closed_forward_mass, forward_mass
from .hmm import Hmm, log_prior, m_step
from .lm import LanguageModel
from .sentence_em import add_up_rows, sent


@dataclass
class Replica:
    """``arcs(src, dst, wid, k, mass)`` on the executors; states, backing off and words in arrays."""

    arcs: DataFrame
    names: list[str]
    length: np.ndarray
    words: list[str]
    alpha: np.ndarray
    stop: np.ndarray
    start: int
    phi_src: np.ndarray
    phi_dst: np.ndarray
    phi_k: np.ndarray

    def push_down(self, x: np.ndarray) -> np.ndarray:
        """Adds to every state what backs off to it, longest histories first."""
        for n in range(int(self.length.max(initial=0)), 0, -1):
            at = np.flatnonzero(self.length[self.phi_src] == n)
            np.add.at(x, self.phi_dst[at], self.phi_k[at, None] * x[self.phi_src[at]])
        return x

    def pull_up(self, x: np.ndarray) -> np.ndarray:
        """Adds to every state what it gets by backing off, shortest histories first."""
        x = x.copy()
        for n in range(1, int(self.length.max(initial=0)) + 1):
            at = np.flatnonzero(self.length[self.phi_src] == n)
            x[self.phi_src[at]] += self.phi_k[at, None] * x[self.phi_dst[at]]
        return x


def replicate(lm: LanguageModel, tags: int, most_values: int = 64_000_000) -> Replica:
    """The automaton with arcs written once and states collected, if states and words times tags stay below ``most_values``."""
    ids = settle(lm.states.select("hist", "len").withColumn("sid", F.monotonically_increasing_id()))
    words = settle(lm.arcs.where(F.col("word") != STOP).select("word").distinct())
    size = ids.count() + words.count()
    if size * (tags + 1) > most_values:
        raise ValueError(f"{size} states and words with {tags} tags: train with distributed.variational_em instead")
    states = ids.orderBy("len", "hist").toPandas()
    names = list(states["hist"])
    # Spark's ids are mapped to places by a table of the same bound.
    order = np.argsort(states["sid"].to_numpy())
    rank = states["sid"].to_numpy()[order], order
    place = {h: i for i, h in enumerate(names)}
    vocabulary = sorted(r.word for r in words.collect())
    spark = lm.arcs.sparkSession
    numbered = spark.createDataFrame(pa.table({"word": pa.array(vocabulary, pa.string()), "wid": pa.array(np.arange(len(vocabulary)), pa.int64())}))
    alpha = closed_forward_mass(lm) if lm.visits is not None else forward_mass(lm)[0]
    got = alpha.toPandas()
    mass = np.zeros(len(names))
    mass[[place[h] for h in got["hist"]]] = got["alpha"]
    ended = lm.arcs.where(F.col("word") == STOP).select("hist", "k").toPandas()
    stop = np.zeros(len(names))
    np.add.at(stop, [place[h] for h in ended["hist"]], ended["k"])
    back = lm.phi.select("hist", "dest", "k").toPandas()
    keyed = ids.select("hist", "sid")
    rows = lm.arcs.where("dest is not null").join(keyed.withColumnRenamed("sid", "s"), "hist").join(keyed.select(F.col("hist").alias("dest"), F.col("sid").alias("d")), "dest").join(numbered, "word")
    box = spark.sparkContext.broadcast((*rank, mass))

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, to, mass = box.value
        for b in batches:
            src, dst = (to[np.searchsorted(key, b.column(c).to_numpy())] for c in ("s", "d"))
            k = b.column("k").to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(src, pa.int32()), pa.array(dst, pa.int32()), pa.array(b.column("wid").to_numpy(), pa.int32()), b.column("k"), pa.array(k * mass[src])], ["src", "dst", "wid", "k", "mass"])

    arcs = rows.select("s", "d", "wid", "k").mapInArrow(number, "src int, dst int, wid int, k double, mass double")
    # Neighbours in the order of sources share blocks, so a task sends few.
    count, cores = lm.arcs.count(), spark.sparkContext.defaultParallelism
    parts = max(1, -(-count // 250_000), min(cores, -(-count // 10_000)))
    arcs = settle(arcs.repartitionByRange(parts, "src").sortWithinPartitions("src"), arrow_rows=100_000)
    return Replica(arcs, names, states["len"].to_numpy().astype(int), vocabulary, mass, stop, place[START], np.array([place[h] for h in back["hist"]], np.int64), np.array([place[h] for h in back["dest"]], np.int64), back["k"].to_numpy(float))


def one_pass(r: Replica, past: np.ndarray, future: np.ndarray, said: np.ndarray, max_tags: int | None = None, block: int = 8192) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Flows of every arc's best tags: mass into states, next tags of states, tags of words, and entropy."""
    t, n, v = past.shape[1], len(r.names), len(r.words)
    box = r.arcs.sparkSession.sparkContext.broadcast((past, future, said))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        past, future, said = box.value
        sums, entropy = [{}, {}, {}], 0.0

        def add(which: int, at: np.ndarray, rows: np.ndarray) -> None:
            order = np.argsort(at, kind="stable")
            at, rows = at[order], rows[order]
            first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
            total, at = np.add.reduceat(rows, first, axis=0), at[first]
            cuts = np.flatnonzero(np.concatenate([[True], at[1:] // block != at[:-1] // block]))
            for i, j in zip(cuts, [*cuts[1:], len(at)], strict=True):
                key = int(at[i]) // block
                if key not in sums[which]:
                    sums[which][key] = np.zeros((block, t))
                sums[which][key][at[i:j] - key * block] += total[i:j]

        for b in batches:
            if not len(b):
                continue
            src, dst, wid = (b.column(c).to_numpy() for c in ("src", "dst", "wid"))
            k, mass = b.column("k").to_numpy()[:, None], b.column("mass").to_numpy()[:, None]
            logit = past[src] + said[wid] + future[dst]
            phi = softmax(logit, said[wid] > -600)
            if max_tags:
                top = np.argsort(-phi, axis=1, kind="stable")[:, :max_tags]
                cut = np.zeros_like(phi)
                np.put_along_axis(cut, top, np.take_along_axis(phi, top, 1), 1)
                phi = cut / cut.sum(axis=1, keepdims=True)
            entropy -= float((mass * phi * log0(phi)).sum())
            add(0, dst, mass * phi), add(1, src, k * phi), add(2, wid, mass * phi)
        # A key below zero is sent also where its sum is zero.
        yield from sent([(-1, np.array([[entropy]])), *(((which << 40) + key, x) for which, held in enumerate(sums) for key, x in held.items())])

    out = [np.zeros((-(-size // block) * block, t)) for size in (n, n, v)]
    entropy = 0.0
    for row in add_up_rows(r.arcs.mapInArrow(run, "key long, sums binary"), lambda key: (1, 1) if key < 0 else (block, t)).collect():
        x = np.frombuffer(row.sums)
        if row.key < 0:
            entropy = float(x[0])
        else:
            which, key = row.key >> 40, row.key & ((1 << 40) - 1)
            out[which][key * block : (key + 1) * block] = x.reshape(block, t)
    box.unpersist()
    return out[0][:n], out[1][:n], out[2][:v], entropy


def _closed(r: Replica, come: np.ndarray, go: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Forward mass by last tag (the last column begins), next tag by own arcs (the last column stops), and that with backing off."""
    a = np.concatenate([come, np.zeros((len(come), 1))], axis=1)
    a[r.start, -1] = 1
    b = np.concatenate([go, r.stop[:, None]], axis=1)
    return r.push_down(a), b, r.pull_up(b)


def variational_em(r: Replica, hmm: Hmm, sentences: float, iters: int = 5, prior: float = 0.1, max_tags: int | None = None, damping: float = 0.0, tol: float = 0.0, each: Callable | None = None) -> tuple[Hmm, list[dict]]:
    """Training from ``hmm``, whose words are those of ``r`` (more may follow them, for words not seen): the model and a log row an iteration.

    ``damping`` keeps a share of the former logits of every arc; training ends early where the bound moves by less than ``tol``.
    """
    v, log = len(r.words), []
    if hmm.words[:v] != r.words:
        raise ValueError("the model's words are not those of the automaton")
    said = np.where(hmm.allowed[:, :v], log0(hmm.emis[:, :v]), -1e3).T
    none = np.zeros((len(r.names), len(hmm.tags)))
    # The first distributions follow the emissions alone.
    come, go, _, _ = one_pass(r, none, none, said)
    a, b, bt = _closed(r, come, go)
    held = None
    for i in range(iters):
        began = time.time()
        lt = log0(hmm.trans)
        now = [(a / np.maximum(r.alpha, 1e-300)[:, None]) @ lt[:, :-1], bt @ lt[:-1].T, said]
        held = now if held is None or not damping else [(1 - damping) * x + damping * y for x, y in zip(now, held, strict=True)]
        come, go, y, entropy = one_pass(r, *held, max_tags)
        a, b, bt = _closed(r, come, go)
        x, y = a.T @ b, y.T
        transition = float((x * lt)[x > 0].sum())
        emission = float((y * log0(hmm.emis[:, :v]))[y > 0].sum())
        row = {"iteration": i, "bound": transition + emission + entropy, "transition": transition, "emission": emission, "entropy": entropy}
        row["map"] = sentences * row["bound"] + log_prior(hmm, prior, prior)
        full = np.concatenate([y, np.zeros((len(y), len(hmm.words) - v))], axis=1)
        hmm = m_step(hmm, sentences * x, sentences * full, prior, prior)
        said = np.where(hmm.allowed[:, :v], log0(hmm.emis[:, :v]), -1e3).T
        log.append(row | {"seconds": time.time() - began})
        if each:
            each(i, hmm)
        if i and tol and abs(log[-1]["bound"] - log[-2]["bound"]) < tol:
            break
    return hmm, log
