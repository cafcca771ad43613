"""Word automata as tables: closures, forward mass, straight lines, unions, composition."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.corpus import START, STOP
from ..sources.storage import settle
from .lm import LanguageModel


def backoff_closure(lm: LanguageModel) -> DataFrame:
    """``hist, anc, kprod``: all states reached by backing off, the state itself among them; at most ``order - 1`` rows a state."""
    now = lm.states.select("hist", F.col("hist").alias("anc"), F.lit(1.0).alias("kprod"))
    step = lm.phi.select(F.col("hist").alias("anc"), F.col("dest").alias("next"), "k")
    done = [now]
    for _ in range(lm.order - 1):
        now = now.join(step, "anc").select("hist", F.col("next").alias("anc"), (F.col("kprod") * F.col("k")).alias("kprod"))
        done.append(now)
    return reduce(DataFrame.unionByName, done)


def edges(lm: LanguageModel) -> DataFrame:
    """Word arcs and backoff arcs as ``src, dst, k``, summed."""
    moves = lm.arcs.where("dest is not null").select(F.col("hist").alias("src"), F.col("dest").alias("dst"), "k")
    return moves.unionByName(lm.phi.select(F.col("hist").alias("src"), F.col("dest").alias("dst"), "k")).groupBy("src", "dst").agg(F.sum("k").alias("k"))


def final_mass(lm: LanguageModel, alpha: DataFrame) -> float:
    """Probability of having stopped, from forward mass ``hist, alpha``."""
    stop = lm.arcs.where(F.col("word") == STOP).select("hist", "k")
    return stop.join(alpha, "hist").agg(F.sum(F.col("k") * F.col("alpha"))).first()[0] or 0.0


def forward_mass(lm: LanguageModel, tol: float = 1e-9, max_sweeps: int = 1000, init: DataFrame | None = None, every: int = 8) -> tuple[DataFrame, int, float]:
    """``hist, alpha`` by sweeps over all arcs until the mass that has stopped is nearly one.

    Each sweep is one join and one aggregation; the driver sees one number every few
    sweeps.  ``init`` starts from an earlier solution.
    """
    moves = settle(edges(lm))
    begin = lm.states.select("hist", F.when(F.col("hist") == START, 1.0).otherwise(0.0).alias("b"))
    begin = settle(begin)
    alpha = settle((init.select("hist", "alpha") if init is not None else begin.withColumnRenamed("b", "alpha")))
    sweeps, mass = 0, 0.0
    while sweeps < max_sweeps:
        for _ in range(min(every, max_sweeps - sweeps)):
            come = moves.join(alpha, moves["src"] == alpha["hist"]).groupBy("dst").agg(F.sum(F.col("k") * F.col("alpha")).alias("come"))
            alpha = begin.join(come, begin["hist"] == come["dst"], "left").select("hist", (F.col("b") + F.coalesce("come", F.lit(0.0))).alias("alpha"))
            sweeps += 1
        alpha = settle(alpha)
        mass = final_mass(lm, alpha)
        if abs(1 - mass) <= tol:
            break
    return alpha, sweeps, mass


def closed_forward_mass(lm: LanguageModel) -> DataFrame:
    """``hist, alpha`` of the ``residual`` estimator: visits over sentences, no sweep."""
    total = lm.visits.where(F.col("hist") == START).select(F.col("visits").alias("n"))
    return lm.visits.crossJoin(F.broadcast(total)).select("hist", (F.col("visits") / F.col("n")).alias("alpha"))


def backward_mass(lm: LanguageModel, sweeps: int = 200) -> DataFrame:
    """``hist, beta``: probability of ever stopping from each state; one where weights are normalised."""
    moves = settle(edges(lm))
    stop = settle(lm.states.join(lm.arcs.where(F.col("word") == STOP).select("hist", F.col("k").alias("e")), "hist", "left").select("hist", F.coalesce("e", F.lit(0.0)).alias("e")))
    beta = stop.withColumnRenamed("e", "beta")
    for i in range(sweeps):
        back = moves.join(beta, moves["dst"] == beta["hist"]).groupBy("src").agg(F.sum(F.col("k") * F.col("beta")).alias("b"))
        beta = stop.join(back, stop["hist"] == back["src"], "left").select("hist", (F.col("e") + F.coalesce("b", F.lit(0.0))).alias("beta"))
        if i % 8 == 7:
            beta = settle(beta)
    return beta


def strict_failure(lm: LanguageModel) -> tuple[DataFrame, DataFrame]:
    """Arcs ``hist, word, dest, k, correction`` and backoff weights ``hist, dest, k`` under which a state backs off only for words it has no arc for.

    Signed corrections take back what backing off would add to words that the state has;
    the backoff weight is scaled up to what is then left.
    """
    low = lm.arcs.select(F.col("hist").alias("dest_state"), "word", F.col("dest").alias("low_dest"), F.col("k").alias("low_k"))
    own = lm.arcs.select("hist", "word")
    shadow = lm.phi.select("hist", F.col("dest").alias("dest_state"), F.col("k").alias("phi_k")).join(low, "dest_state").join(own, ["hist", "word"], "left_semi")
    seen = shadow.groupBy("hist").agg(F.sum("low_k").alias("seen"))
    scale = lm.phi.join(seen, "hist", "left").select("hist", "dest", F.expr("k / (1 - coalesce(seen, 0))").alias("k"))
    fixed = shadow.join(scale.select("hist", F.col("k").alias("scaled")), "hist").select("hist", "word", F.col("low_dest").alias("dest"), (-F.col("scaled") * F.col("low_k")).alias("k"))
    return lm.arcs.select("hist", "word", "dest", "k", F.lit(False).alias("correction")).unionByName(fixed.withColumn("correction", F.lit(True))), scale


def straight_line(s: DataFrame) -> DataFrame:
    """Arcs ``seq_id, src, dst, word`` of the machine that accepts each row's words alone."""
    return s.select("seq_id", F.posexplode(F.concat("words", F.array(F.lit(STOP)))).alias("src", "word")).select("seq_id", "src", (F.col("src") + 1).alias("dst"), "word")


def union_automaton(s: DataFrame) -> DataFrame:
    """Parallel paths, one for each sentence, leaving the start with the sentence's share."""
    total = s.agg(F.sum("mult").alias("total"))
    line = straight_line(s).join(s.select("seq_id", "mult"), "seq_id").crossJoin(F.broadcast(total))
    name = lambda p: F.when(F.col(p) == 0, F.lit(START)).otherwise(F.concat_ws(":", "seq_id", p))
    return line.select(name("src").alias("src"), name("dst").alias("dst"), "word", F.when(F.col("src") == 0, F.col("mult") / F.col("total")).otherwise(1.0).alias("k"))


def prefix_tree(s: DataFrame) -> DataFrame:
    """The same distribution with common beginnings shared: ``src, dst, word, k``."""
    w = s.select(F.concat(F.array(F.lit(START)), "words", F.array(F.lit(STOP))).alias("w"), "mult")
    steps = w.select(F.explode(F.expr("transform(sequence(2, size(w)), i -> named_struct('src', array_join(slice(w, 1, i - 1), ' '), 'word', get(w, i - 1)))")).alias("x"), "mult")
    counts = steps.groupBy("x.src", "x.word").agg(F.sum("mult").alias("c"))
    total = counts.groupBy("src").agg(F.sum("c").alias("t"))
    return counts.join(total, "src").select("src", F.concat_ws(" ", "src", "word").alias("dst"), "word", (F.col("c") / F.col("t")).alias("k"))


def concat_automaton(s: DataFrame) -> DataFrame:
    """One line through all sentences by ``seq_id``: each sentence's places follow those of the sentences before it."""
    sizes = s.select("seq_id", (F.size("words") + 1).alias("n"), F.expr("seq_id div 100000").alias("part"))
    parts = sizes.groupBy("part").agg(F.sum("n").alias("n"))
    before = parts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    inner = sizes.withColumn("inner", F.sum("n").over(Window.partitionBy("part").orderBy("seq_id")) - F.col("n")).join(before, "part")
    line = straight_line(s).join(inner.select("seq_id", (F.col("inner") + F.col("before")).alias("at")), "seq_id")
    return line.select((F.col("at") + F.col("src")).alias("src"), (F.col("at") + F.col("dst")).alias("dst"), "word", F.lit(1.0).alias("k"))


def compose(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs of arcs that read the same word: ``src, dst`` as pairs, weights multiplied, other columns of both kept."""
    left = a.select(F.col("src").alias("s1"), F.col("dst").alias("d1"), "word", F.col("k").alias("k1"))
    extra = [c for c in b.columns if c not in ("src", "dst", "word", "k")]
    right = b.select(F.col("src").alias("s2"), F.col("dst").alias("d2"), "word", F.col("k").alias("k2"), *extra)
    return left.join(right, "word").select(F.struct(F.col("s1").alias("x"), F.col("s2").alias("y")).alias("src"), F.struct(F.col("d1").alias("x"), F.col("d2").alias("y")).alias("dst"), "word", *extra, (F.col("k1") * F.col("k2")).alias("k"))


def reachable(arcs: DataFrame, start, most: int = 1000) -> DataFrame:
    """Arcs of ``src, dst, ...`` that can be reached from the start state."""
    got = settle(arcs.where(F.col("src") == start).select(F.col("dst").alias("q")).distinct())
    seen = got.unionByName(arcs.where(F.col("src") == start).select(F.col("src").alias("q"))).distinct()
    size = -1
    for _ in range(most):
        seen = settle(seen.unionByName(arcs.join(seen, arcs["src"] == seen["q"]).select(F.col("dst").alias("q"))).distinct())
        if (now := seen.count()) == size:
            break
        size = now
    return arcs.join(seen, arcs["src"] == seen["q"], "left_semi")


def is_unambiguous(arcs: DataFrame, start, finals: list) -> bool:
    """Whether no string has two accepting paths: in the product with itself no two different states are both reached by, and lead on with, the same word."""
    a = arcs.withColumn("k", F.lit(1.0))
    pair = settle(compose(a, a).select("src", "dst").distinct())
    first = F.struct(F.lit(start).alias("x"), F.lit(start).alias("y"))
    forward = settle(reachable(pair, first).select("src", "dst"))
    # Backward from pairs of final states.
    good = forward.where(F.col("dst.x").isin(finals) & F.col("dst.y").isin(finals)).select("dst").distinct()
    size = -1
    good = settle(good.select(F.col("dst.x").alias("x"), F.col("dst.y").alias("y")))
    while (now := good.count()) != size:
        size = now
        back = forward.join(good, (F.col("dst.x") == F.col("x")) & (F.col("dst.y") == F.col("y"))).select(F.col("src.x").alias("x"), F.col("src.y").alias("y"))
        good = settle(good.unionByName(back).distinct())
    return good.where("x <> y").isEmpty()


def split_states(arcs: DataFrame, finals: list) -> DataFrame:
    """The same distribution with each state remembering the word that led to it; finals stay one."""
    named = lambda q, w: F.when(F.col(q).isin(finals), F.col(q).cast("string")).otherwise(F.concat_ws("/", q, w))
    come = arcs.select(F.col("dst").alias("mid"), F.col("word").alias("by")).distinct()
    on = arcs.join(come, arcs["src"] == come["mid"], "left")
    return on.select(F.when(F.col("by").isNull(), F.col("src").cast("string")).otherwise(F.concat_ws("/", "src", "by")).alias("src"), named("dst", "word").alias("dst"), "word", "k")


def sentence_logprob(lm: LanguageModel, s: DataFrame) -> DataFrame:
    """``seq_id, words, logprob`` by longest match: each position takes the longest state that ends before it and has the word, or backs off.

    All paths count: the probability of a word sums over the states on the backoff chain.
    """
    chain = backoff_closure(lm)
    reach = settle(chain.join(lm.arcs.select(F.col("hist").alias("anc"), "word", "k"), "anc").groupBy("hist", "word").agg(F.sum(F.col("kprod") * F.col("k")).alias("p")))
    w = s.select("seq_id", "mult", F.concat(F.array(F.lit(START)), "words", F.array(F.lit(STOP))).alias("w"))
    at = w.select("seq_id", F.posexplode("w").alias("i", "word"), "w").where("i > 0")
    ends = F.expr(f"transform(sequence(1, least(i, {lm.order - 1})), k -> array_join(slice(w, i - k + 1, k), ' '))")
    at = at.select("seq_id", "i", "word", F.explode(ends).alias("hist"))
    best = at.join(lm.states, "hist").groupBy("seq_id", "i", "word").agg(F.max_by("hist", "len").alias("hist"))
    scored = best.join(reach, ["hist", "word"], "left")
    return scored.groupBy("seq_id").agg(F.count("*").alias("words"), F.sum(F.log("p")).alias("logprob"), F.sum(F.when(F.col("p").isNull(), 1).otherwise(0)).alias("unseen"))


def sample_sentences(lm: LanguageModel, count: int, seed: int = 0, most: int = 200, cells: int = 64) -> DataFrame:
    """``seq_id, words`` drawn from the automaton; uniforms come from a hash of seed, sequence and step.

    Moves out of a state lie side by side on the unit interval, which is cut into cells; a draw is joined with
    the moves of its cell alone.  All ``count`` sentences are returned, or an error is raised if one has not
    stopped after ``most`` moves.
    """
    spark = lm.arcs.sparkSession
    moves = lm.arcs.select("hist", "word", F.coalesce("dest", F.lit("")).alias("dest"), "k").unionByName(lm.phi.select("hist", F.lit(None).cast("string").alias("word"), "dest", "k"))
    order = Window.partitionBy("hist").orderBy("word", "dest")
    moves = moves.withColumn("high", F.sum("k").over(order)).withColumn("next", F.lead("k").over(order))
    # Rounding must leave no gap above the last move.
    moves = moves.select("hist", "word", "dest", (F.col("high") - F.col("k")).alias("low"), F.when(F.col("next").isNull(), 2.0).otherwise(F.col("high")).alias("high"))
    spread = F.expr(f"sequence(cast(floor(low * {cells}) as int), cast(least(floor(high * {cells}), {cells - 1}) as int))")
    table = settle(moves.where(f"floor(low * {cells}) <= {cells - 1}").withColumn("cell", F.explode(spread)))
    live = spark.range(count).select(F.col("id").alias("seq_id"), F.lit(START).alias("hist"), F.expr("cast(array() as array<string>)").alias("words"))
    done = []
    for step in range(most):
        u = F.expr(f"pmod(xxhash64(seq_id, {step}, {seed}), 1000000007) / 1000000007D")
        drawn = live.withColumn("u", u).withColumn("cell", F.floor(F.col("u") * cells).cast("int"))
        moved = drawn.join(table, ["hist", "cell"]).where("low <= u and u < high")
        over = F.coalesce(F.col("word") == STOP, F.lit(False))
        moved = settle(moved.select("seq_id", F.col("dest").alias("hist"), F.when(F.col("word").isNull() | over, F.col("words")).otherwise(F.concat("words", F.array("word"))).alias("words"), over.alias("over")))
        done.append(moved.where("over").select("seq_id", "words"))
        live = moved.where("not over").select("seq_id", "hist", "words")
        if live.isEmpty():
            break
    else:
        raise RuntimeError(f"sentences go on after {most} moves: raise most")
    return reduce(DataFrame.unionByName, done)
