"""Quality rules whose cutoffs are controlled for risk.

A rule rejects a document when one of its measures lies above a cutoff.  Cutoffs come from
labelled documents: per stratum (language) and rule, candidates on a fixed grid are tried
from the mildest to the strictest, and a candidate is accepted while the exact binomial
upper bound on its rate of rejecting good documents stays at or below the rule's risk.
The strictest of the leading run of accepted candidates is the cutoff (fixed-sequence
testing, so one stratum's candidates need no further correction); the error budget
``DELTA`` is divided by the number of tested (stratum, rule) pairs (Bonferroni) and the
risk ``ALPHA`` by the number of rules.  With confidence ``1 - DELTA``, all strata together
thus reject a share of ``ALPHA`` of their good documents at most.

A stratum whose good documents are too few for any cutoff of a single rule (1,151 with four
strata) has its rules tested as one: their shares over fixed ``SCALES`` go up and down
together, so the whole risk is spent on one sequence, and 217 good documents can do.  Which
way a stratum goes depends on the number of its labels alone, not on what they show, so the
guarantee holds for both.  With fewer still nothing can be guaranteed, and the rules are off.

Counting is an aggregation over all labelled documents by (stratum, rule, grid place); what
is left, ``strata x rules x GRID`` counts, is handled by stratum in ``applyInPandas``.

Base measures (per text; null text has none): n_words, word_chars, n_symbols, n_dup_lines,
n_repeat_words; ``base_failed`` documents are never kept.

Defined results: a null or empty text fails the base rule (fewer than 20 words); a null
language is a stratum of its own; repeated label rows count as often as they occur, and a
document with conflicting labels counts once for each; documents without a label are
judged by the cutoffs; an empty label table turns all rules off.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import WORD, own_name, stored

SYMBOLS = b"#*$%&|<>"
BLANKS = b" \t\n\x0b\x0c\r"
WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30

ALPHA = 0.02
DELTA = 0.05
GRID = 200
#: The rules tested as one.
ANY = "any"
#: Measures of the rules, each between 0 and 1.
RULES = ("symbol_share", "dup_line_share", "repeat_share", "loud_share")
#: Shares that count alike where the rules are tested as one.
SCALES = {"symbol_share": 0.5, "dup_line_share": 1.0, "repeat_share": 1.0, "loud_share": 0.5}
BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
MEASURES = (*BASE, "n_lines", "n_loud")


def repeat_words(words: list[bytes]) -> int:
    """Words that lie in a window of WINDOW words which the text has twice or more."""
    n = len(words) - WINDOW + 1
    if n < 2:
        return 0
    names: dict[bytes, int] = {}
    ids = np.fromiter((names.setdefault(w, len(names)) for w in words), dtype=np.int64, count=len(words))
    if len(names) > len(words) - WINDOW:  # too few repeats for a whole window
        return 0
    width = 1
    while width < WINDOW:  # exact ranks of windows of double width
        pair = ids[:-width] * (int(ids.max()) + 1) + ids[width:]
        ids = np.unique(pair, return_inverse=True)[1].reshape(-1)
        width *= 2
    twice = np.bincount(ids)[ids] > 1
    if not twice.any():
        return 0
    cover = np.zeros(len(words) + 1, dtype=np.int64)
    at = np.flatnonzero(twice)
    cover[at] += 1
    np.subtract.at(cover, at + WINDOW, 1)
    return int((np.cumsum(cover)[:-1] > 0).sum())


def measure(text: str | None) -> tuple[int, ...]:
    """The MEASURES of one text."""
    if not text:
        return (0,) * len(MEASURES)
    data = text.encode()
    words = data.split()
    bare = data.translate(None, BLANKS)
    word_chars = len(text) - (len(data) - len(bare))
    symbols = len(data) - len(data.translate(None, SYMBOLS))
    seen: set[str] = set()
    dup = lines = 0
    for line in text.split("\n"):
        if line.encode().strip(BLANKS):
            lines += 1
            if line in seen:
                dup += 1
            else:
                seen.add(line)
    loud = sum(1 for w in words if len(w) > 1 and (w[-1] == 33 or (w.isupper() and w.isalpha())))
    return len(words), word_chars, symbols, dup, repeat_words(words), lines, loud


def measured(docs: DataFrame, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """The kept columns with a struct ``m`` of the measures of the text."""
    keep = list(docs.columns if keep is None else keep)
    m = own_name(docs, "m")
    kind = T.StructType([T.StructField(n, T.LongType(), False) for n in MEASURES])
    schema = T.StructType([*(docs.schema[c] for c in keep), T.StructField(m, kind, False)])
    arrow = pa.struct([pa.field(n, pa.int64(), False) for n in MEASURES])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [measure(t) for t in batch.column(text).to_pylist()]
            columns = [pa.array(c, pa.int64()) for c in zip(*rows)] or [pa.array([], pa.int64())] * len(MEASURES)
            struct = pa.StructArray.from_arrays(columns, fields=list(arrow))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), struct], [*keep, m])

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(each, schema)


def shares(m: str) -> dict[str, Column]:
    """The measures of the rules, as shares."""
    part = lambda a, b: F.coalesce(F.least(F.lit(1.0), F.col(f"{m}.{a}") / F.greatest(F.lit(1), F.col(f"{m}.{b}"))), F.lit(0.0))
    return {"symbol_share": part("n_symbols", "word_chars"), "dup_line_share": part("n_dup_lines", "n_lines"), "repeat_share": part("n_repeat_words", "n_words"), "loud_share": part("n_loud", "n_words")}


def base_failed(m: str):
    return (F.col(f"{m}.n_words") < MIN_WORDS) | (100 * F.col(f"{m}.n_repeat_words") > MAX_REPEAT_PERCENT * F.col(f"{m}.n_words"))


def place(share):
    """Place of a share on the grid: the number of grid cutoffs ``i / GRID`` it exceeds."""
    return F.least(F.lit(GRID), F.ceil(share * GRID)).cast("int")


def log_binomial_tail(k: int, n: int, p: float) -> float:
    """log P(X <= k) for X binomial with n and p, exact up to rounding.

    Below the mean, terms shrink by a growing factor from k down; they are added until the
    geometric series that bounds all the others is below 1e-17 of the sum, and that bound is
    added too, so the result is never too small.
    """
    if k >= n:
        return 0.0
    first = math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) + k * math.log(p) + (n - k) * math.log1p(-p)
    term = total = 1.0
    for i in range(k, 0, -1):
        factor = i * (1 - p) / ((n - i + 1) * p)
        term *= factor
        total += term
        if factor < 1 and term * factor / (1 - factor) < 1e-17 * total:
            total += term * factor / (1 - factor)
            break
    return min(0.0, first + math.log(total))


def needed(risk: float, delta: float) -> int:
    """Good documents, none rejected, that a cutoff takes at the least."""
    return math.ceil(math.log(delta) / math.log1p(-risk))


def bound_holds(rejected: int, n: int, risk: float, delta: float) -> bool:
    """Whether the exact upper confidence bound (level 1 - delta) on the rate is at most
    ``risk``: seeing so few rejections would have probability delta or less otherwise."""
    if rejected >= risk * n:
        return False
    return log_binomial_tail(rejected, n, risk) <= math.log(delta)


def choose(counts: np.ndarray, n: int, risk: float, delta: float) -> int | None:
    """The strictest grid cutoff of the accepted run, from the mildest on; None: none.

    ``counts[i]`` good documents have place i; cutoff c rejects those of places above c.
    """
    above = np.concatenate([np.cumsum(counts[::-1])[::-1][1:], [0]])
    best = None
    for c in range(len(counts) - 2, -1, -1):
        if not bound_holds(int(above[c]), n, risk, delta):
            break
        best = c
    return best


def cutoffs(holdout: DataFrame, stratum: str, m: str, alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """One row per stratum and rule with a cutoff: (stratum, rule, cutoff).

    ``holdout`` has the good labelled documents that pass the base rule.
    """
    parts = shares(m)
    parts[ANY] = F.greatest(*[v / SCALES[r] for r, v in parts.items()])
    named = F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), place(F.least(F.lit(1.0), s)).alias("at")) for r, s in parts.items()]))
    counts = holdout.select(F.col(stratum).alias("stratum"), named.alias("x")).groupBy("stratum", "x.rule", "x.at").agg(F.count(F.lit(1)).alias("n"))
    counts = stored(counts, "quality-counts")
    strata = max(1, counts.select("stratum").distinct().count())
    each_delta, risk = delta / (strata * len(RULES)), alpha / len(RULES)

    def decide(group: pd.DataFrame) -> pd.DataFrame:
        out = []
        n = int(group.loc[group["rule"] == ANY, "n"].sum())
        alone = n >= needed(risk, each_delta)
        for rule, part in group.groupby("rule", sort=True):
            if (rule == ANY) == alone:
                continue
            at = np.zeros(GRID + 1, dtype=np.int64)
            np.add.at(at, part["at"].to_numpy(), part["n"].to_numpy())
            c = choose(at, n, risk, each_delta) if alone else choose(at, n, alpha, delta / strata)
            if c is not None:
                out += [(group["stratum"].iloc[0], r, c / GRID * (1 if alone else SCALES[r])) for r in ([rule] if alone else RULES)]
        return pd.DataFrame(out, columns=["stratum", "rule", "cutoff"])

    return counts.groupBy("stratum").applyInPandas(decide, "stratum string, rule string, cutoff double")


def wide_cutoffs(holdout: DataFrame, stratum: str, m: str, **risk) -> DataFrame:
    """One row per stratum with a column per rule (null: off)."""
    found = cutoffs(holdout, stratum, m, **risk)
    wide = found.groupBy("stratum").agg(*[F.max(F.when(F.col("rule") == r, F.col("cutoff"))).alias(f"cut_{r}") for r in RULES])
    return stored(wide, "quality-cutoffs")


def judge(rows: DataFrame, wide: DataFrame, stratum: str, m: str) -> tuple[DataFrame, Column]:
    """The rows with their stratum's cutoffs under names of their own, and the array of the
    names of the rules that a row breaks."""
    own = {c: own_name(rows, c) for c in wide.columns}
    rows = rows.join(wide.select(*[F.col(c).alias(n) for c, n in own.items()]), F.col(f"`{stratum}`").eqNullSafe(F.col(own["stratum"])), "left")
    return rows, F.array_compact(F.array(*[F.when(v > F.col(own[f"cut_{r}"]), F.lit(r)) for r, v in shares(m).items()]))


def holdout_of(rows: DataFrame, labels: DataFrame, m: str) -> DataFrame:
    """Good labelled documents that pass the base rule: what a cutoff must not reject."""
    good = labels.where("quality = 1").select(F.col("doc_id").alias("__label"))
    return rows.where(~base_failed(m)).join(good, F.col("doc_id") == F.col("__label")).drop("__label")


def quality(docs: DataFrame, labels: DataFrame, **risk) -> DataFrame:
    """doc_id, the base measures, base_failed, kept and broken of every document."""
    rows = stored(measured(docs.select("doc_id", "lang", "text"), keep=["doc_id", "lang"]), "quality-measures")
    wide = wide_cutoffs(holdout_of(rows, labels, "__m"), "lang", "__m", **risk)
    out, broken = judge(rows, wide, "lang", "__m")
    failed = base_failed("__m")
    return out.select("doc_id", *[F.col(f"__m.{n}").alias(n) for n in BASE], failed.alias("base_failed"), (~failed & (F.size(broken) == 0)).alias("kept"), broken.alias("broken"))


def keep_good(docs: DataFrame, labels: DataFrame, **risk) -> DataFrame:
    """The documents that the rules keep, with the columns they came with.

    Measures are taken once for the labelled documents and once for all: they cost less
    than writing all texts a second time.
    """
    marked = docs.select("doc_id", "lang", "text").join(labels.where("quality = 1").select("doc_id").distinct(), "doc_id", "left_semi")
    rows = stored(measured(marked, keep=["doc_id", "lang"]), "quality-measures")
    wide = wide_cutoffs(holdout_of(rows, labels, "__m"), "lang", "__m", **risk)
    m = own_name(docs, "m")
    out, broken = judge(measured(docs), wide, "lang", m)
    return out.where(~base_failed(m) & (F.size(broken) == 0)).select(*[F.col(f"`{c}`") for c in docs.columns])
