"""Similarity of word sequences under edits: the summed weight of all alignments, in a bottom-up table.

Deleting a word of the left name weighs 1 - c, inserting one of the right 1 - c', copying an equal word c c', an edit its
probability. order='canonical' lets a delete never follow an insert directly, so words left over between two matches
count once and, without edits, same-order names score as the closed form over sets; order='any' counts each interleaving,
as a free recursion does, and may exceed 1. edit_weight='core' multiplies an edit by the mean core probability of each
side. symmetric=True lets an edit apply in either direction.

engine='native' is a fold of column expressions inside Spark's own execution, for typos, joined words and initials in
either direction. engine='arrow' runs the table in Arrow batches, for any edit, as short forms from a dictionary are.
engine='auto' takes the native one where it applies.
"""

from __future__ import annotations

from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from placematch.operators.edits import Abbreviation, Concat, Typo
from placematch.operators.similarity import with_profiles


def score(left: list[tuple[str, float]], right: list[tuple[str, float]], edits=(), order: str = "canonical", edit_weight: str = "plain", symmetric: bool = True) -> float:
    """The table has two layers: paths whose last step was an insert, and others."""
    n, m = len(left), len(right)
    a, b = [w for w, _ in left], [w for w, _ in right]
    free = [[0.0] * (m + 1) for _ in range(n + 1)]
    ins = [[0.0] * (m + 1) for _ in range(n + 1)]
    free[0][0] = 1.0
    shapes = {s for e in edits for s in e.shapes} | ({(q, p) for e in edits for p, q in e.shapes} if symmetric else set())
    for i in range(n + 1):
        for j in range(m + 1):
            total = free[i][j] if i + j == 0 else 0.0
            if i:
                total += (1 - left[i - 1][1]) * (free[i - 1][j] + (ins[i - 1][j] if order == "any" else 0.0))
            if i and j and a[i - 1] == b[j - 1]:
                total += left[i - 1][1] * right[j - 1][1] * (free[i - 1][j - 1] + ins[i - 1][j - 1])
            for p, q in shapes:
                if p <= i and q <= j and (before := free[i - p][j - q] + ins[i - p][j - q]):
                    wa, wb = a[i - p : i], b[j - q : j]
                    for e in edits:
                        if ((p, q) in e.shapes and e.fits(wa, wb)) or (symmetric and (p, q) != (1, 1) and (q, p) in e.shapes and e.fits(wb, wa)):
                            weight = e.pi
                            if edit_weight == "core":
                                weight *= sum(c for _, c in left[i - p : i]) / p * sum(c for _, c in right[j - q : j]) / q
                            total += weight * before
            free[i][j] = total
            if j:
                ins[i][j] = (1 - right[j - 1][1]) * (free[i][j - 1] + ins[i][j - 1])
    return free[n][m] + ins[n][m]


def trace(left, right, edits=(), order: str = "canonical") -> list[tuple[float, str]]:
    """All alignments with their weights, heaviest first, for explaining the score of short names."""
    out: list[tuple[float, str]] = []

    def go(i, j, last, weights, steps):
        if i == len(left) and j == len(right):
            out.append((prod(weights), " ".join(steps)))
            return
        if i < len(left) and (order == "any" or last != "insert"):
            go(i + 1, j, "delete", [*weights, 1 - left[i][1]], [*steps, f"-{left[i][0]}"])
        if j < len(right):
            go(i, j + 1, "insert", [*weights, 1 - right[j][1]], [*steps, f"+{right[j][0]}"])
        if i < len(left) and j < len(right) and left[i][0] == right[j][0]:
            go(i + 1, j + 1, "copy", [*weights, left[i][1] * right[j][1]], [*steps, f"={left[i][0]}"])
        for e in edits:
            for p, q, flip in {*((p, q, False) for p, q in e.shapes), *((q, p, True) for p, q in e.shapes if p != q)}:
                if i + p <= len(left) and j + q <= len(right):
                    wa, wb = [w for w, _ in left[i : i + p]], [w for w, _ in right[j : j + q]]
                    if e.fits(wb, wa) if flip else e.fits(wa, wb):
                        go(i + p, j + q, e.kind, [*weights, e.pi], [*steps, f"{e.kind}:{'_'.join(wa)}>{'_'.join(wb)}"])

    go(0, 0, "", [], [])
    return sorted(out, reverse=True)


def native(edits) -> bool:
    return all(isinstance(e, (Typo, Concat)) or (isinstance(e, Abbreviation) and not e.short) for e in edits)


def native_column(left: Column, right: Column, edits=(), order: str = "canonical", edit_weight: str = "plain", symmetric: bool = True) -> Column:
    """The same table as nested folds: over left words, all rows so far; over right words, a row of (free, ins) cells. An
    edit of p words for q looks p rows and q cells back, which is null, and weighs nothing, before the table's begin."""
    cell = lambda free, ins: F.struct(free.cast("double").alias("free"), ins.cast("double").alias("ins"))
    zero = F.lit(0.0)
    word = lambda side, at, back: F.get(side, at - back)["word"]  # noqa: E731  the word `back` steps before position `at`, which counts from 1
    run = lambda side, at, n: F.concat(*[word(side, at, k) for k in range(n, 0, -1)])
    first = lambda side, at, n: F.concat(*[F.substring(word(side, at, k), 1, 1) for k in range(n, 0, -1)])

    def fits(e, n: int, many: Column, i: Column, one: Column, j: Column) -> Column:
        """Whether edit e turns the n words of `many` that end at i into the word of `one` at j."""
        y = word(one, j, 1)
        if isinstance(e, Typo):
            x = word(many, i, 1)
            return (F.levenshtein(x, y, e.max_dist) >= 0) & (x != y) & (F.least(F.length(x), F.length(y)) > e.longer_than)
        return (run(many, i, n) if isinstance(e, Concat) else first(many, i, n)) == y

    def mean(side: Column, at: Column, n: int) -> Column:
        return sum((F.get(side, at - k)["c"] for k in range(1, n + 1)), zero) / n

    shapes = [(e, p, q) for e in edits for p, q in {*e.shapes, *([(q, p) for p, q in e.shapes] if symmetric else [])}]

    def row(rows: Column | None, x: Column | None) -> Column:
        """The next row, given the rows before and the left word; the first row where both are None."""
        i = None if rows is None else F.size(rows)
        before = None if rows is None else F.element_at(rows, -1)
        head = cell(F.lit(1.0), zero) if rows is None else cell((1 - x["c"]) * (before[0]["free"] + (before[0]["ins"] if order == "any" else zero)), zero)

        def add(acc, y):
            j = F.size(acc)
            last = F.element_at(acc, -1)
            free = zero
            if rows is not None:
                up, corner = F.get(before, j), F.get(before, j - 1)
                free = (1 - x["c"]) * (up["free"] + (up["ins"] if order == "any" else zero)) + F.when(x["word"] == y["word"], x["c"] * y["c"] * (corner["free"] + corner["ins"])).otherwise(0.0)
                for e, p, q in shapes:
                    from_ = F.get(F.get(rows, i - p), j - q)
                    ok = fits(e, p, left, i, right, j) if q == 1 else fits(e, q, right, j, left, i)
                    weight = e.pi * (mean(left, i, p) * mean(right, j, q) if edit_weight == "core" else 1)
                    free = free + F.when(ok, weight * F.coalesce(from_["free"] + from_["ins"], zero)).otherwise(0.0)
            return F.concat(acc, F.array(cell(free, (1 - y["c"]) * (last["free"] + last["ins"]))))

        return F.aggregate(right, F.array(head), add)

    table = F.aggregate(left, F.array(row(None, None)), lambda rows, x: F.concat(rows, F.array(row(rows, x))))
    last = F.element_at(F.element_at(table, -1), -1)
    return last["free"] + last["ins"]


def similarity(pairs: DataFrame, profiles: DataFrame, edits=(), order: str = "canonical", edit_weight: str = "plain", symmetric: bool = True, engine: str = "auto") -> DataFrame:
    """pairs with score. profiles hold the words in order, repeats kept."""
    rows = with_profiles(pairs, profiles)
    return score_rows(rows, edits, order, edit_weight, symmetric, engine)


def score_rows(rows: DataFrame, edits=(), order: str = "canonical", edit_weight: str = "plain", symmetric: bool = True, engine: str = "arrow") -> DataFrame:
    """rows with left and right; adds score and drops both."""
    if engine == "native" and not native(edits):
        raise ValueError("the native engine has typos, joined words and initials only")
    if engine == "native" or (engine == "auto" and native(edits)):
        return rows.withColumn("score", native_column(F.col("left"), F.col("right"), edits, order, edit_weight, symmetric)).drop("left", "right")
    edits = list(edits)

    @F.pandas_udf("double")
    def run(left, right):
        import pandas as pd

        words = lambda xs: [(x["word"], float(x["c"])) for x in xs]
        return pd.Series([score(words(a), words(b), edits, order, edit_weight, symmetric) for a, b in zip(left, right, strict=True)], dtype=float)

    return rows.withColumn("score", run("left", "right")).drop("left", "right")


def bound(left: Column, right: Column) -> Column:
    """An upper bound of the closed form: the smallest 1 - c of words without a partner. Pairs below a threshold by it
    need no full scoring when there are no edits."""
    words = lambda xs: F.transform(xs, lambda x: x["word"])
    lone = lambda xs, ys: F.filter(xs, lambda x: ~F.array_contains(words(ys), x["word"]))
    worst = lambda xs, ys: F.aggregate(lone(xs, ys), F.lit(1.0), lambda acc, x: F.least(acc, 1 - x["c"]))
    return F.least(worst(left, right), worst(right, left))


__all__ = ["bound", "native_column", "score", "score_rows", "similarity", "trace"]
