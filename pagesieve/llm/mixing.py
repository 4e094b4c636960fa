"""Mixing sources to target weights by iterative proportional fitting (operator 2).

The words of each cell (source, language, topic) are counted over the whole table. A token budget turns a cell's share
of the sample into one sampling probability, share * budget / tokens, which can't exceed 1, so no share may exceed tokens / budget.
Raking finds shares within these bounds: it scales them to the target share of every source, then of every language,
then of every topic, round after round, until the bounded shares meet all three, so the expected tokens do too. A document is
taken if the hash of its id falls under its cell's probability, so a retry, or another run, takes the same ones.

A target that all documents of its value can't fill is lowered to what they hold, and the other targets of that margin are
raised in proportion. Where margins still can't all be met (a source in one language only, say), the rounds end with what
misses least; ``margins`` reports targets beside expected shares, and ``tolerance`` makes a miss an error.

A few cells (up to CELLS) are raked in the driver and sent to all tasks; more are raked as a table, by the same steps. The
given tables have no topics; ``form_of`` tells forms of text apart in their place.

Defined cases: null sources, languages and topics are the value ""; a null text has no
tokens; a document without tokens gets probability 1, as it costs none of the budget, and so does every document if the budget
is no less than all tokens; a null id is hashed by its text; repeated rows are taken or left together;
target values that no document has are left out and the others scaled to sum to one; other
columns are kept or ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pagesieve.llm.packing import fresh, small_batches
from pagesieve.storage import discard, materialise

CELLS, ROUNDS, CLOSE = 10_000, 300, 1e-9
BUDGET_SHARE, SEED = 0.5, 20
#: Exponents that flatten the shares found, where no targets are given.
FLATTEN = {"source": 0.7, "lang": 0.7, "topic": 0.8}
MARGINS = tuple(FLATTEN)


def count_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def form_of(text: Column, tokens: Column) -> Column:
    """A stand-in for a topic: the form of the text."""
    return (
        F.when(text.contains(" | "), "table").when(text.rlike(r"[%#*&$!]{2}"), "noisy").when(tokens < 100, "brief").when(tokens < 1000, "prose").otherwise("long")
    )


def cell_columns(docs: DataFrame, text_col: str = "text", source_col: str = "source", lang_col: str = "lang", topic: Column | None = None) -> list[Column]:
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    named = {"source": F.col(source_col), "lang": F.col(lang_col), "topic": form_of(text, count_words(text)) if topic is None else topic}
    return [F.coalesce(c.cast("string"), F.lit("")).alias(f"_{m}") for m, c in named.items()] + [count_words(text).alias("_tokens")]


def flattened(sums: dict[str, float], power: float) -> dict[str, float]:
    raised = {k: v**power if v > 0 else 0.0 for k, v in sums.items()}
    total = sum(raised.values())
    return {k: v / total for k, v in raised.items()} if total else {}


def attainable(goal, most):
    """Targets lowered to ``most`` where they exceed it, the others raised in proportion, so that they sum to one if they can."""
    import numpy as np

    goal, most = np.asarray(goal, np.float64), np.asarray(most, np.float64)
    order = np.argsort(np.divide(most, goal, out=np.full(len(goal), np.inf), where=goal > 0), kind="stable")
    out, left, weight = goal.copy(), 1.0, float(goal.sum())
    for i in order:
        if goal[i] <= 0:
            continue
        out[i] = min(most[i], left * goal[i] / weight) if weight > 0 else 0.0
        left, weight = left - out[i], weight - goal[i]
    return out


def rake(cells, targets, budget_share: float = 1.0, rounds: int = ROUNDS, close: float = CLOSE):
    """``cells``: (source, lang, topic, tokens). Shares of a sample of ``budget_share`` of all tokens, none above what its cell holds.

    Returns shares, the targets by margin as they are attainable, and the largest miss of a margin. Each margin's factors are solved for
    exactly, the others held: sums of min(bound, factor * rest) are concave in the factor, so Newton's steps rise to the target.
    """
    import numpy as np

    tokens = np.array([c[3] for c in cells], np.float64)
    if not tokens.sum():
        return np.zeros(len(cells)), {m: {} for m in MARGINS}, 0.0
    base = tokens / tokens.sum()
    most = base / min(1.0, budget_share)
    codes, goals, named = [], [], {}
    for k, margin in enumerate(MARGINS):
        values = sorted({c[k] for c in cells})
        place = {v: i for i, v in enumerate(values)}
        codes.append(np.array([place[c[k]] for c in cells]))
        there = np.bincount(codes[-1], base, minlength=len(values))
        goal = np.array([targets[margin].get(v, 0.0) for v in values]) * (there > 0)
        goals.append(attainable(goal / goal.sum() if goal.sum() else there, np.bincount(codes[-1], most, minlength=len(values))))
        named[margin] = dict(zip(values, goals[-1].tolist(), strict=True))
    factors = [np.ones(len(g)) for g in goals]
    bounded = lambda: np.minimum(most, base * np.prod([f[c] for f, c in zip(factors, codes, strict=True)], axis=0))
    miss = 1.0
    for _ in range(rounds):
        for k, (code, goal) in enumerate(zip(codes, goals, strict=True)):
            rest = base * np.prod([f[c] for i, (f, c) in enumerate(zip(factors, codes, strict=True)) if i != k], axis=0)
            full = np.zeros(len(goal))
            np.maximum.at(full, code, np.divide(most, rest, out=np.zeros(len(rest)), where=rest > 0))
            f = np.minimum(factors[k], full)
            for _ in range(100):
                now = f[code] * rest
                gap = goal - np.bincount(code, np.minimum(most, now), minlength=len(goal))
                slope = np.bincount(code, np.where(now <= most * (1 + 1e-12), rest, 0.0), minlength=len(goal))
                step = np.divide(gap, slope, out=np.zeros(len(goal)), where=slope > 0)
                f = np.clip(f + step, 0.0, full)
                if np.abs(gap).max() < close / 10:
                    break
            factors[k] = f
        share = bounded()
        miss = max(float(np.abs(np.bincount(code, share, minlength=len(goal)) - goal).max()) for code, goal in zip(codes, goals, strict=True))
        if miss < close:
            break
    return bounded(), named, miss


def _probability(tokens: Column, share: Column, total: float, budget_share: float) -> Column:
    if budget_share >= 1:
        return F.lit(1.0)
    return F.when(tokens == 0, 1.0).otherwise(F.least(F.lit(1.0), share * F.lit(budget_share * total) / tokens))


def _rake_table(cells: DataFrame, targets: dict | None, budget_share: float, rounds: int, close: float) -> tuple[DataFrame, float]:
    """The same as ``rake`` for a table of any size: in every round one aggregate for each margin, and a Newton step of all its factors."""
    spark = cells.sparkSession
    total = float(cells.agg(F.sum("tokens")).first()[0] or 0)
    if not total:
        return cells.withColumns({"share": F.lit(0.0), "probability": F.lit(1.0)}), 0.0
    cells = cells.withColumn("base", F.col("tokens") / F.lit(total))
    bound = F.col("base") / F.lit(min(1.0, budget_share))
    factors = {}
    for margin in MARGINS:
        found = cells.groupBy(f"_{margin}").agg(F.sum("base").alias("there"))
        if targets is None:
            wanted = found.withColumn("goal", F.pow(F.col("there") * F.lit(total), F.lit(FLATTEN[margin])))
        else:
            given = spark.createDataFrame([(k, float(v)) for k, v in targets[margin].items()], "value string, goal double")
            wanted = found.join(given, found[f"_{margin}"] == given["value"], "left").drop("value").withColumn("goal", F.coalesce("goal", F.lit(0.0)))
        wanted = materialise(wanted.withColumn("goal", F.when(F.col("there") > 0, F.col("goal")).otherwise(0.0)))
        if not wanted.agg(F.sum("goal")).first()[0]:
            wanted = wanted.withColumn("goal", F.col("there"))
        # targets above what a value holds are lowered, until the others fit
        held, most = wanted, F.col("there") / F.lit(min(1.0, budget_share))
        full, left = 0.0, held.agg(F.sum("goal")).first()[0]
        lowered = held.withColumn("fixed", F.lit(False))
        while True:
            scaled = F.when(F.col("fixed"), most).otherwise(F.col("goal") * F.lit((1.0 - full) / left if left else 0.0))
            after = materialise(lowered.withColumn("now", scaled).withColumn("fixed", F.col("fixed") | (F.col("now") > most)))
            sums = after.agg(F.sum(F.when(F.col("fixed"), most).otherwise(0.0)).alias("full"), F.sum(F.when(F.col("fixed"), 0.0).otherwise(F.col("goal"))).alias("left"), F.count(F.when(F.col("now") > most * (1 + 1e-12), 1)).alias("over")).first()
            if not sums["over"]:
                break
            full, left, lowered = sums["full"], sums["left"], after.drop("now")
        factors[margin] = materialise(after.select(f"_{margin}", F.least(F.col("now"), most).alias("goal"), F.lit(1.0).alias("f")))

    def placed() -> DataFrame:
        rows = cells
        for m in MARGINS:
            rows = rows.join(factors[m].select(f"_{m}", F.col("f").alias(f"f_{m}")), f"_{m}")
        return rows

    every = F.col("base") * F.col("f_source") * F.col("f_lang") * F.col("f_topic")
    miss = 1.0
    for _ in range(rounds):
        misses = []
        for m in MARGINS:
            rest = F.col("base")
            for other in MARGINS:
                rest = rest if other == m else rest * F.col(f"f_{other}")
            sums = placed().groupBy(f"_{m}").agg(
                F.sum(F.least(bound, every)).alias("s"), F.sum(F.when(every <= bound * F.lit(1 + 1e-12), rest).otherwise(0.0)).alias("slope"), F.max(F.when(rest > 0, bound / rest).otherwise(0.0)).alias("full")
            )
            step = F.when(F.col("slope") > 0, (F.col("goal") - F.col("s")) / F.col("slope")).otherwise(0.0)
            told = factors[m].join(sums, f"_{m}").withColumn("miss", F.abs(F.col("goal") - F.col("s")))
            new = materialise(told.select(f"_{m}", "goal", F.greatest(F.lit(0.0), F.least(F.col("full"), F.least("f", "full") + step)).alias("f"), "miss"))
            misses.append(new.agg(F.max("miss")).first()[0] or 0.0)
            discard(factors[m])
            factors[m] = new
        miss = max(misses)
        if miss < close:
            break
    made = placed().withColumn("share", F.least(bound, every))
    return materialise(made.withColumn("probability", _probability(F.col("tokens"), F.col("share"), total, budget_share)).drop("base", *(f"f_{m}" for m in MARGINS))), miss


def plan(docs: DataFrame, targets: dict[str, dict[str, float]] | None = None, budget_share: float = BUDGET_SHARE, most_cells: int = CELLS, rounds: int = ROUNDS, close: float = CLOSE, tolerance: float | None = None, **columns) -> DataFrame:
    """_source, _lang, _topic, tokens, share, probability: one row for each cell. A margin missed by over ``tolerance``, if given, is an error."""
    small_batches(docs.sparkSession)
    keys = [f"_{m}" for m in MARGINS]
    cells = materialise(docs.select(*cell_columns(docs, **columns)).groupBy(*keys).agg(F.sum("_tokens").alias("tokens")))
    if cells.count() > most_cells:
        made, miss = _rake_table(cells, targets, budget_share, rounds, close)
    else:
        held = sorted(tuple(r) for r in cells.select(*keys, "tokens").collect())
        if targets is None:
            targets = {}
            for k, margin in enumerate(MARGINS):
                sums: dict[str, int] = {}
                for c in held:
                    sums[c[k]] = sums.get(c[k], 0) + c[3]
                targets[margin] = flattened(sums, FLATTEN[margin])
        share, _, miss = rake(held, targets, budget_share, rounds, close)
        total = float(sum(c[3] for c in held))
        rows = [(*c, float(s)) for c, s in zip(held, share, strict=True)]
        made = docs.sparkSession.createDataFrame(rows, ", ".join(f"{k} string" for k in keys) + ", tokens long, share double")
        made = made.withColumn("probability", _probability(F.col("tokens"), F.col("share"), total, budget_share))
    if tolerance is not None and miss > tolerance:
        raise ValueError(f"the margins can't be met: a share misses its target by {miss:.4g}")
    return made


def margins(cells: DataFrame, targets: dict[str, dict[str, float]]) -> DataFrame:
    """margin, value, tokens, target, expected: the wanted share of each value beside its share of the expected sample; ``cells`` from ``plan``."""
    total = cells.agg(F.sum(F.col("tokens") * F.col("probability")).alias("n"))
    out = None
    for margin in MARGINS:
        weight = float(sum(targets[margin].values())) or 1.0
        given = cells.sparkSession.createDataFrame([(k, float(v) / weight) for k, v in targets[margin].items()], "value string, target double")
        sums = cells.groupBy(F.col(f"_{margin}").alias("value")).agg(F.sum("tokens").alias("tokens"), F.sum(F.col("tokens") * F.col("probability")).alias("s")).join(total)
        row = sums.join(given, "value", "left").select(F.lit(margin).alias("margin"), "value", "tokens", F.coalesce("target", F.lit(0.0)).alias("target"), F.when(F.col("n") > 0, F.col("s") / F.col("n")).otherwise(0.0).alias("expected"))
        out = row if out is None else out.unionByName(row)
    return out


def chance(id_col: str, text_col: str, seed: int = SEED) -> Column:
    """A number from 0 to under 1 that belongs to the document."""
    own = F.when(F.col(id_col).isNull(), F.xxhash64(F.lit(seed), F.col(text_col))).otherwise(F.xxhash64(F.lit(seed), F.col(id_col)))
    return F.shiftrightunsigned(own, 11) / F.lit(float(1 << 53))


def _placed(docs: DataFrame, id_col: str, text_col: str, seed: int, most_cells: int, **how) -> tuple[DataFrame, dict[str, str]]:
    """``docs`` with its cell's columns, and what those are called here."""
    shape = {k: how.pop(k) for k in ("source_col", "lang_col", "topic") if k in how}
    cells = plan(docs, most_cells=most_cells, text_col=text_col, **shape, **how)
    few = cells.count() <= most_cells  # a proven bound on what is sent
    called = {k: fresh(docs.columns, f"_{k}") for k in (*MARGINS, "tokens", "share", "probability", "chance")}
    keys = [called[m] for m in MARGINS]
    cells = cells.select(*(F.col(f"_{m}").alias(called[m]) for m in MARGINS), F.col("share").alias(called["share"]), F.col("probability").alias(called["probability"]))
    own = cell_columns(docs, text_col, **shape)
    own = [c.alias(called[k]) for c, k in zip(own, (*MARGINS, "tokens"), strict=True)]
    rows = docs.select("*", *own, chance(id_col, text_col, seed).alias(called["chance"]))
    return rows.join(F.broadcast(cells) if few else cells, keys), called


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = SEED, most_cells: int = CELLS, **how) -> DataFrame:
    """doc_id, source, lang, topic, tokens, target_share, probability, sampled: one row for each row of ``docs``."""
    rows, at = _placed(docs, id_col, text_col, seed, most_cells, **how)
    named = [F.col(at[m]).alias(m) for m in MARGINS]
    taken = F.col(at["chance"]) < F.col(at["probability"])
    return rows.select(F.col(id_col).alias("doc_id"), *named, F.col(at["tokens"]).alias("tokens"), F.col(at["share"]).alias("target_share"), F.col(at["probability"]).alias("probability"), taken.alias("sampled"))


def sample(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = SEED, most_cells: int = CELLS, **how) -> DataFrame:
    """The rows of ``docs`` that are taken, with all their columns."""
    rows, at = _placed(docs, id_col, text_col, seed, most_cells, **how)
    return rows.where(F.col(at["chance"]) < F.col(at["probability"])).select(*docs.columns)
