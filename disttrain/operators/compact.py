"""Training on a word automaton that fits one machine: the whole iteration in array kernels.

``collect`` checks the number of arcs first; beyond it ``distributed`` trains on tables.
Arc ``a`` goes from ``src`` to ``dst`` with word ``word`` and weight ``k``; ``stop`` holds each
state's weight of ending; backing off keeps the last tag.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

import numpy as np
from pyspark.sql import functions as F

from ..functions.kernels import log0, project_simplex, softmax
from ..sources.corpus import START, STOP
from .hmm import Hmm, log_prior, m_step
from .lm import LanguageModel


@dataclass
class Machine:
    names: list[str]
    length: np.ndarray
    start: int
    src: np.ndarray
    dst: np.ndarray
    word: np.ndarray
    k: np.ndarray
    phi_src: np.ndarray
    phi_dst: np.ndarray
    phi_k: np.ndarray
    stop: np.ndarray
    words: list[str]
    alpha: np.ndarray | None = None

    @property
    def states(self) -> int:
        return len(self.names)

    def sweep(self, x: np.ndarray, weight: np.ndarray | None = None) -> np.ndarray:
        """One relaxation sweep of mass (states, or states x anything) along all arcs."""
        k = self.k if weight is None else weight
        out = np.zeros_like(x)
        wide = (slice(None),) + (None,) * (x.ndim - 1)
        np.add.at(out, self.dst, k[wide] * x[self.src])
        np.add.at(out, self.phi_dst, self.phi_k[wide] * x[self.phi_src])
        return out

    def forward(self, tol: float = 1e-12, most: int = 100_000, init: np.ndarray | None = None) -> tuple[np.ndarray, int]:
        """Forward mass by sweeps until nearly all mass has stopped, and the number of sweeps."""
        begin = np.zeros(self.states)
        begin[self.start] = 1
        x = begin.copy() if init is None else init.copy()
        for i in range(most):
            if abs(1 - x @ self.stop) <= tol and i:
                return x, i
            x = begin + self.sweep(x)
        return x, most

    def backward(self, tol: float = 1e-13, most: int = 100_000) -> np.ndarray:
        x = self.stop.copy()
        for _ in range(most):
            y = self.stop.copy()
            np.add.at(y, self.src, self.k * x[self.dst])
            np.add.at(y, self.phi_src, self.phi_k * x[self.phi_dst])
            if np.abs(y - x).max() < tol:
                return y
            x = y
        return x

    def push_down(self, x: np.ndarray) -> np.ndarray:
        """Adds to every state what backs off to it, longest histories first."""
        x = x.copy()
        for n in range(int(self.length.max(initial=0)), 0, -1):
            at = np.flatnonzero(self.length[self.phi_src] == n)
            np.add.at(x, self.phi_dst[at], self.phi_k[at, None] * x[self.phi_src[at]])
        return x

    def pull_up(self, x: np.ndarray) -> np.ndarray:
        """Adds to every state what it gets by backing off, shortest histories first."""
        x = x.copy()
        for n in range(1, int(self.length.max(initial=0)) + 1):
            at = np.flatnonzero(self.length[self.phi_src] == n)
            np.add.at(x, self.phi_src[at], self.phi_k[at, None] * x[self.phi_dst[at]])
        return x


def collect(lm: LanguageModel, most_arcs: int = 5_000_000) -> Machine:
    """The automaton of a language model, if it has no more than ``most_arcs`` arcs."""
    size = lm.arcs.count()
    if size > most_arcs:
        raise ValueError(f"{size} arcs: train with distributed.variational_em instead")
    arcs = lm.arcs.select("hist", "word", "dest", "k").toPandas()
    phi = lm.phi.select("hist", "dest", "k").toPandas()
    states = lm.states.toPandas().sort_values(["len", "hist"])
    names = list(states["hist"])
    at = {h: i for i, h in enumerate(names)}
    moving = arcs[arcs["word"] != STOP].sort_values(["hist", "word"])
    words = sorted(set(moving["word"]))
    wid = {w: i for i, w in enumerate(words)}
    stop = np.zeros(len(names))
    for h, k in arcs[arcs["word"] == STOP][["hist", "k"]].itertuples(index=False):
        stop[at[h]] += k
    to = lambda xs, d: np.array([d[x] for x in xs], np.int64)
    phi = phi.sort_values("hist")
    m = Machine(names, states["len"].to_numpy().astype(int), at[START], to(moving["hist"], at), to(moving["dest"], at), to(moving["word"], wid), moving["k"].to_numpy(float), to(phi["hist"], at), to(phi["dest"], at), phi["k"].to_numpy(float), stop, words)
    if lm.visits is not None:
        seen = lm.visits.select("hist", "visits").toPandas()
        m.alpha = np.zeros(len(names))
        m.alpha[to(seen["hist"], at)] = seen["visits"]
        m.alpha /= m.alpha[m.start]
    else:
        m.alpha, _ = m.forward()
    return m


# -- one-tag family: phi[arc, tag]


def init_phi(m: Machine, hmm: Hmm) -> np.ndarray:
    """Each arc's tags by the emission probabilities of its word, over what is permitted."""
    e = hmm.emis[:, m.word].T + 1e-12
    e = np.where(hmm.allowed[:, m.word].T, e, 0)
    return e / e.sum(axis=1, keepdims=True)


def flows(m: Machine, phi: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A: forward mass by last tag (column T begins); B: next tag by own arcs (column T stops); and B with backing off."""
    t = phi.shape[1]
    a = np.zeros((m.states, t + 1))
    mass = (m.alpha[m.src] * m.k)[:, None] * phi
    for j in range(t):
        a[:, j] = np.bincount(m.dst, mass[:, j], m.states)
    a[m.start, t] += 1
    b = np.zeros((m.states, t + 1))
    own = m.k[:, None] * phi
    for j in range(t):
        b[:, j] = np.bincount(m.src, own[:, j], m.states)
    b[:, t] = m.stop
    return m.push_down(a), b, m.pull_up(b)


def potentials(m: Machine, phi: np.ndarray, hmm: Hmm) -> tuple[np.ndarray, np.ndarray]:
    """What a state's past says of the next tag, and what its future says of the last tag."""
    a, _, bt = flows(m, phi)
    lt = log0(hmm.trans)
    past = (a / np.maximum(m.alpha, 1e-300)[:, None]) @ lt
    return past[:, :-1], bt @ lt[:-1].T


def e_step_parallel(m: Machine, phi: np.ndarray, hmm: Hmm, max_tags: int | None = None) -> np.ndarray:
    """Every arc's block at once, each at its best for the others as they were."""
    past, future = potentials(m, phi, hmm)
    logit = past[m.src] + log0(hmm.emis)[:, m.word].T + future[m.dst]
    new = softmax(logit, hmm.allowed[:, m.word].T)
    if max_tags:
        kept = np.argsort(-new, axis=1, kind="stable")[:, :max_tags]
        cut = np.zeros_like(new)
        np.put_along_axis(cut, kept, np.take_along_axis(new, kept, 1), 1)
        new = cut / cut.sum(axis=1, keepdims=True)
    return new


def e_step_block(m: Machine, phi: np.ndarray, hmm: Hmm, arc: int) -> np.ndarray:
    """One arc's block at its exact best, the others fixed.  An arc from a state to itself is iterated."""
    phi = phi.copy()
    for _ in range(50 if m.src[arc] == m.dst[arc] else 1):
        past, future = potentials(m, phi, hmm)
        logit = past[m.src[arc]] + log0(hmm.emis)[:, m.word[arc]] + future[m.dst[arc]]
        phi[arc] = softmax(logit[None], hmm.allowed[:, m.word[arc]][None])[0]
    return phi


def expected_counts(m: Machine, phi: np.ndarray, hmm: Hmm) -> tuple[np.ndarray, np.ndarray]:
    """Transition and emission counts a sentence."""
    a, b, _ = flows(m, phi)
    emis = np.zeros_like(hmm.emis)
    mass = (m.alpha[m.src] * m.k)[:, None] * phi
    for j in range(phi.shape[1]):
        emis[j] = np.bincount(m.word, mass[:, j], emis.shape[1])
    return a.T @ b, emis


def lower_bound(m: Machine, phi: np.ndarray, hmm: Hmm) -> dict[str, float]:
    """The variational bound a sentence and its three parts."""
    x, y = expected_counts(m, phi, hmm)
    trans = float((x * log0(hmm.trans))[x > 0].sum())
    emis = float((y * log0(hmm.emis))[y > 0].sum())
    entropy = -float(((m.alpha[m.src] * m.k)[:, None] * phi * log0(phi)).sum())
    return {"bound": trans + emis + entropy, "transition": trans, "emission": emis, "entropy": entropy}


def gradient(m: Machine, phi: np.ndarray, hmm: Hmm) -> np.ndarray:
    """Of the bound by phi, up to a constant in each block: one hop back and one forward."""
    past, future = potentials(m, phi, hmm)
    return (m.alpha[m.src] * m.k)[:, None] * (past[m.src] + log0(hmm.emis)[:, m.word].T + future[m.dst] - log0(phi) - 1)


def variational_em(m: Machine, hmm: Hmm, sentences: float, iters: int = 10, inner: int = 1, prior: float = 0.1, how: str = "parallel", max_tags: int | None = None, damping: float = 0.0, phi: np.ndarray | None = None, guard: bool = False, tol: float = 0.0) -> tuple[Hmm, np.ndarray, list[dict]]:
    """Variational EM: ``parallel`` updates all blocks at once, ``sequential`` one after another."""
    phi = init_phi(m, hmm) if phi is None else phi
    log: list[dict] = []
    for i in range(iters):
        began = time.time()
        for _ in range(inner):
            if how == "sequential":
                for arc in range(len(m.k)):
                    phi = e_step_block(m, phi, hmm, arc)
                continue
            new = e_step_parallel(m, phi, hmm, max_tags)
            new = (1 - damping) * new + damping * phi
            # The parallel step tends to improve the bound; the guard halves the step until it does.
            for _ in range(8 if guard else 0):
                if lower_bound(m, new, hmm)["bound"] >= lower_bound(m, phi, hmm)["bound"]:
                    break
                new = 0.5 * (new + phi)
            phi = new
        part = lower_bound(m, phi, hmm)
        x, y = expected_counts(m, phi, hmm)
        part |= {"iteration": i, "map": sentences * part["bound"] + log_prior(hmm, prior, prior)}
        hmm = m_step(hmm, sentences * x, sentences * y, prior, prior)
        log.append(part | {"seconds": time.time() - began})
        if i and tol and abs(log[-1]["bound"] - log[-2]["bound"]) < tol:
            break
    return hmm, phi, log


def gradient_ascent(m: Machine, hmm: Hmm, sentences: float, iters: int = 20, step: float = 1.0, how: str = "softmax", prior: float = 0.1, inner: int = 1) -> tuple[Hmm, np.ndarray, list[dict]]:
    """Ascent on phi by logits or by projection onto the simplex, with backtracking; theta by its closed step."""
    phi, log = init_phi(m, hmm), []
    allowed = hmm.allowed[:, m.word].T
    weight = np.maximum(m.alpha[m.src] * m.k, 1e-300)[:, None]
    for i in range(iters):
        began, size = time.time(), step
        for _ in range(inner):
            now = lower_bound(m, phi, hmm)["bound"]
            g = gradient(m, phi, hmm)
            for _ in range(12):
                if how == "softmax":
                    slope = phi * (g - (phi * g).sum(axis=1, keepdims=True)) / weight
                    new = softmax(log0(phi) + size * slope, allowed)
                else:
                    new = project_simplex(phi + size * np.where(phi > 1e-12, g / weight, 0), allowed)
                if lower_bound(m, new, hmm)["bound"] >= now:
                    phi = new
                    break
                size /= 2
        part = lower_bound(m, phi, hmm)
        x, y = expected_counts(m, phi, hmm)
        hmm = m_step(hmm, sentences * x, sentences * y, prior, prior)
        log.append(part | {"iteration": i, "seconds": time.time() - began})
    return hmm, phi, log


# -- matched orders: phi[arc, last tag, tag]


def value_to_go(m: Machine, hmm: Hmm, tol: float = 1e-12, most: int = 100_000) -> np.ndarray:
    """Best achievable value from each state and last tag on: the fixed point of a soft dynamic program.

    On a straight line its exponential is the usual backward variable.
    """
    t = hmm.emis.shape[0]
    r = np.zeros((m.states, t + 1))
    lt, le = log0(hmm.trans), log0(hmm.emis)[:, m.word].T
    for _ in range(most):
        z = lt[None, :, :t] + (le + r[m.dst][:, :t])[:, None, :]
        top = z.max(axis=2)
        soft = top + np.log(np.exp(z - top[:, :, None]).sum(axis=2))
        new = m.stop[:, None] * lt[None, :, t][0][None, :]
        np.add.at(new, m.src, m.k[:, None] * soft)
        np.add.at(new, m.phi_src, m.phi_k[:, None] * r[m.phi_dst])
        if np.abs(new - r).max() < tol:
            return new
        r = new
    return r


def e_step_matched(m: Machine, hmm: Hmm) -> np.ndarray:
    r, t = value_to_go(m, hmm), hmm.emis.shape[0]
    z = log0(hmm.trans)[None, :, :t] + (log0(hmm.emis)[:, m.word].T + r[m.dst][:, :t])[:, None, :]
    z = np.exp(z - z.max(axis=2, keepdims=True)) * hmm.allowed[:, m.word].T[:, None, :]
    return z / z.sum(axis=2, keepdims=True)


def matched_counts(m: Machine, phi: np.ndarray, tol: float = 1e-13, most: int = 100_000) -> tuple[np.ndarray, np.ndarray, float]:
    """Transition counts, emission counts by arc and tag, and entropy, by forward sweeps over (state, last tag)."""
    t = phi.shape[2]
    begin = np.zeros((m.states, t + 1))
    begin[m.start, t] = 1
    a = begin
    for _ in range(most):
        come = m.k[:, None] * np.einsum("at,atu->au", a[m.src], phi)
        new = begin.copy()
        np.add.at(new[:, :t], m.dst, come)
        np.add.at(new, m.phi_dst, m.phi_k[:, None] * a[m.phi_src])
        if np.abs(new - a).max() < tol:
            break
        a = new
    joint = (m.k[:, None] * a[m.src])[:, :, None] * phi
    x = np.zeros((t + 1, t + 1))
    x[:, :t] = joint.sum(axis=0)
    x[:, t] = m.stop @ a
    return x, joint.sum(axis=1), -float((joint * log0(phi)).sum())


def matched_bound(m: Machine, phi: np.ndarray, hmm: Hmm) -> float:
    x, by_arc, entropy = matched_counts(m, phi)
    return float((x * log0(hmm.trans))[x > 0].sum() + (by_arc * log0(hmm.emis)[:, m.word].T)[by_arc > 0].sum() + entropy)


def matched_em(m: Machine, hmm: Hmm, sentences: float, iters: int = 10, prior: float = 0.1) -> tuple[Hmm, np.ndarray, list[dict]]:
    """Variational EM at matched tag orders: on sentence unions this is ordinary EM."""
    log, phi = [], None
    for i in range(iters):
        phi = e_step_matched(m, hmm)
        x, by_arc, _ = matched_counts(m, phi)
        log.append({"iteration": i, "bound": matched_bound(m, phi, hmm)})
        y = np.zeros_like(hmm.emis)
        np.add.at(y.T, m.word, by_arc)
        hmm = m_step(hmm, sentences * x, sentences * y, prior, prior)
    return hmm, phi, log


def closed_form_phi(m: Machine, hmm: Hmm, combine: str = "geometric") -> np.ndarray:
    """Matched blocks by averaging over random continuations: ``arithmetic`` averages backward probabilities, ``geometric`` their logs.

    Exact where a state has one continuation; elsewhere only a bound is kept.
    """
    if combine == "geometric":
        return e_step_matched(m, hmm)
    t = hmm.emis.shape[0]
    back = np.zeros((m.states, t + 1))
    for _ in range(10_000):
        go = np.einsum("tu,au->at", hmm.trans[:, :t], hmm.emis[:, m.word].T * back[m.dst][:, :t])
        new = m.stop[:, None] * hmm.trans[None, :, t][0][None, :]
        np.add.at(new, m.src, m.k[:, None] * go)
        np.add.at(new, m.phi_src, m.phi_k[:, None] * back[m.phi_dst])
        if np.abs(new - back).max() < 1e-15:
            break
        back = new
    z = hmm.trans[None, :, :t] * (hmm.emis[:, m.word].T * back[m.dst][:, :t])[:, None, :] + 1e-300
    return z / z.sum(axis=2, keepdims=True)


def union_machine(sentences: list[list[str]], words: list[str], mult: list[int] | None = None) -> Machine:
    """Parallel paths, one a sentence, entered with its share of ``mult`` (even by default); states are numbered by place."""
    mult = [1] * len(sentences) if mult is None else mult
    total = sum(mult)
    at = {w: i for i, w in enumerate(words)}
    src, dst, word, k, stop = [], [], [], [], {}
    states = 1
    for s, times in zip(sentences, mult, strict=True):
        q = 0
        for i, w in enumerate(s):
            src.append(q), dst.append(states), word.append(at[w]), k.append(times / total if i == 0 else 1.0)
            q = states
            states += 1
        stop[q] = stop.get(q, 0.0) + (1.0 if s else times / total)
    e = np.zeros(states)
    for q, p in stop.items():
        e[q] = p
    none = np.zeros(0, np.int64)
    m = Machine([str(i) for i in range(states)], np.ones(states, int), 0, np.array(src), np.array(dst), np.array(word), np.array(k), none, none, np.zeros(0), e, words)
    m.alpha, _ = m.forward()
    return m
