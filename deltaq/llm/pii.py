"""Personal data: fixed patterns seed a bootstrapped contextual extraction, in the JVM only.

The base patterns find emails, addresses, cards and phones.  Their instances are seeds, and
each is an occurrence of the lexical pattern before it (a word and what separates the two).
So is every other token with a digit or an @ after a word, and every other number, which
may hold blanks, brackets, dots and hyphens.  Emails and addresses are learnt and found as
tokens, cards and phones as numbers; neither has a greatest length.  Tokens of 32 letters
and digits or more seed a fifth kind, secrets: a seed alone is not reported, only what
follows a pattern that the seeds induce.  Pairs of pattern and instance are counted over the
whole corpus; patterns are scored by the share of their instances that are known, and
instances by the patterns they occur with, for ``ROUNDS`` rounds.  What then follows a
pattern of high score is personal data too, seen before or not.

The graph holds one row per distinct (pattern, instance): occurrences are pre-aggregated, so
a common instance is one row.  A pattern's rows are only summed, never collected.  Texts
without a digit or an @ hold nothing of any kind and are looked through once.

The patterns run without recursion, and each place of a text is tried a bounded number of
times: groups repeat possessively, which cannot change what matches here, since no group's
end can be given back to what follows; runs are entered at their start only (or where the
match before ended).  Matches become rows, and a running sum over what lies between them
gives their places, so a text of n matches costs n, and nothing of it is held at once.

Defined results: null text is empty and has no spans; repeated rows are judged alike; rows
are told apart by doc_id and text; an empty table gives no rows; extra columns are kept out.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Scratch, own_name

#: Fixed patterns of the base kinds, in the order of the listing.
KINDS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?+[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: The kind that only the method finds, and the shape of its seeds.
SECRET, SECRET_SEED = "secret", r"^(?=[^0-9]*+[0-9])(?=[^A-Za-z]*+[A-Za-z])[A-Za-z0-9+/_-]{32,}+$"
NAMES = (*KINDS, SECRET)
#: Context word and separators; of the word, the pattern keeps the last 20 letters.
HEAD = r"[A-Za-z]{2,}+[\x20:=#]{0,3}+[\x22']?+"
SHORT_HEAD = r"([A-Za-z]{2,20}[\x20:=#]{0,3}[\x22']?)$"
#: What follows: a token with a digit or an @, or a number with its blanks and brackets.
SHAPES = {
    "token": r"(?=[A-Za-z._+-]*+[0-9@])[A-Za-z0-9+][A-Za-z0-9@._+-]{5,}+",
    "number": r"\+?\(?[0-9][\x20().0-9-]*[0-9]",
}
#: The shape that each kind has.
SHAPE_OF = {"email": "token", "ip": "token", "card": "number", "phone": "number", SECRET: "token"}
ROUNDS = 2
#: Least score of a pattern that discovers, and least number of its known instances.
MIN_SCORE, MIN_KNOWN = 0.8, 5
#: Patterns that are broadcast; more are joined by a shuffle.
BROADCAST_PATTERNS = 100_000
#: Characters before a match that its pattern is taken from.
AHEAD = 24


def matches(rows: DataFrame, keys: list[str], wanted: dict[str, str]) -> DataFrame:
    """(keys, name, start, end, ahead, found) of the leftmost non-overlapping matches of each
    pattern, in code points; ``ahead`` ends the text between a match and the one before.

    What lies between matches gives their places, since Spark has no function for these.
    """
    def between(pattern: str) -> Column:
        gaps = F.transform(F.split("text", pattern, -1), lambda g: F.struct(F.length(g).alias("gap"), F.right(g, F.lit(AHEAD)).alias("ahead")))
        return F.arrays_zip(F.regexp_extract_all("text", F.lit(f"({pattern})"), F.lit(1)).alias("found"), gaps.alias("g"))

    # outer, since of an inner explode Spark infers a filter that computes the array again
    named = F.explode_outer(F.array(*[F.struct(F.lit(n).alias("name"), between(p).alias("all")) for n, p in wanted.items()]))
    each = rows.select(*keys, named.alias("x")).select(*keys, "x.name", F.posexplode_outer("x.all").alias("at", "m"))
    each = each.where("m.found is not null").select(*keys, "name", "at", "m.found", "m.g.gap", "m.g.ahead").distinct()
    so_far = Window.partitionBy(*keys, "name").orderBy("at").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    width = F.length("found")
    placed = each.withColumn("end", F.sum(F.col("gap") + width).over(so_far).cast("int"))
    return placed.select(*keys, "name", (F.col("end") - width).alias("start"), "end", "ahead", "found")


def luhn(digits: Column) -> Column:
    """Whether the check digit fits: from the right, every second digit counts double."""
    n = F.length(digits)

    def add(total: Column, i: Column) -> Column:
        d = F.substring(digits, n - i, F.lit(1)).cast("int")
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return total + F.when(i % 2 == 1, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0), add) % 10 == 0


def valid(kind: str, m: Column) -> Column:
    digits = F.regexp_replace(m, "[^0-9]", "")
    if kind == "ip":
        return F.forall(F.split(m, r"\."), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.substring(F.ltrim(p, F.lit("0")), 1, 3).try_cast("int"), F.lit(0)) <= 255))
    if kind == "card":
        return F.when(F.length(digits).between(13, 19), luhn(digits)).otherwise(F.lit(False))
    if kind == "phone":
        return F.length(digits).between(9, 15)
    return F.lit(True)


def base_spans(found: DataFrame) -> DataFrame:
    """The rows of ``matches`` that are base spans, with their kind's number."""
    kinds = F.array(*[F.lit(k) for k in KINDS])
    good = F.coalesce(*[F.when(F.col("name") == k, valid(k, F.col("found"))) for k in KINDS], F.lit(False))
    return found.where(good).withColumn("kind", (F.array_position(kinds, F.col("name")) - 1).cast("int"))


def occurrences(found: DataFrame, base: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, pattern, shape, instance, start, end, base) of what follows a word: the base
    spans, and the tokens and numbers that overlap none."""
    names = F.array(*[F.lit(SHAPE_OF[k]) for k in KINDS])
    known = base.select(*keys, F.col("ahead").alias("head"), F.element_at(names, F.col("kind") + 1).alias("shape"), F.col("found").alias("instance"), "start", "end", F.lit(True).alias("base"))
    width = F.length(F.regexp_extract("found", f"^({HEAD})", 1))
    other = found.where(F.col("name").isin(*SHAPES)).withColumn("width", width)
    instance = F.regexp_replace(F.substring("found", F.col("width") + 1, F.length("found")), r"(?<![._-])[._-]++$", "")
    start = F.col("start") + F.col("width")
    other = other.select(*keys, F.substring("found", F.lit(1), F.col("width")).alias("head"), F.col("name").alias("shape"), instance.alias("instance"), start.alias("start"), (start + F.length(instance)).alias("end"), F.lit(False).alias("base"))
    other = other.where(F.col("instance").rlike("[0-9@]") & (F.length("instance") >= 6))
    ahead = Window.partitionBy(*keys).rowsBetween(Window.unboundedPreceding, -1)  # running in both directions
    before, after = ahead.orderBy("start", F.desc("base")), ahead.orderBy(F.desc("start"), "base")
    both = known.unionByName(other)
    both = both.withColumn("reached", F.max(F.when(F.col("base"), F.col("end"))).over(before)).withColumn("next", F.min(F.when(F.col("base"), F.col("start"))).over(after))
    apart = (F.coalesce("reached", F.lit(0)) <= F.col("start")) & (F.coalesce(F.col("next") >= F.col("end"), F.lit(True)))
    pattern = F.lower(F.regexp_extract(F.right("head", F.lit(AHEAD)), SHORT_HEAD, 1))
    return both.where(F.col("base") | apart).select(*keys, pattern.alias("pattern"), "shape", "instance", "start", "end", "base").where("pattern <> ''")


def patterns(pairs: DataFrame, seeds: DataFrame, space: Scratch, rounds: int = ROUNDS) -> DataFrame:
    """(pattern, shape, kind, score) of the patterns that discover.

    ``pairs``: distinct (pattern, shape, instance); ``seeds``: distinct (instance, kind).
    """
    known = seeds.select("instance", "kind", F.lit(1.0).alias("belief"))
    for i in range(rounds):
        totals = pairs.groupBy("pattern", "shape").agg(F.count(F.lit(1)).alias("n"))
        by_kind = pairs.join(known, "instance").groupBy("pattern", "shape", "kind").agg(F.sum("belief").alias("known"), F.count(F.lit(1)).alias("n_known"))
        scored = by_kind.join(totals, ["pattern", "shape"]).where(F.col("n_known") >= MIN_KNOWN).select("pattern", "shape", "kind", (F.col("known") / F.col("n")).alias("score"))
        scored = space.write(scored.where(F.col("score") >= MIN_SCORE), f"pii-patterns{i}")
        if i + 1 < rounds:
            doubt = F.exp(F.sum(F.log(F.greatest(F.lit(1e-9), 1 - F.col("score")))))
            grown = pairs.join(_light(scored), ["pattern", "shape"]).groupBy("instance", "kind").agg((1 - doubt).alias("belief"))
            known = known.unionByName(grown).groupBy("instance", "kind").agg(F.max("belief").alias("belief"))
    return scored


def _light(learnt: DataFrame) -> DataFrame:
    return F.broadcast(learnt) if learnt.count() <= BROADCAST_PATTERNS else learnt


def may_hold(text: Column) -> Column:
    return F.coalesce(text.rlike("[0-9@]"), F.lit(False))


def spans(docs: DataFrame, keys: list[str], space: Scratch) -> tuple[DataFrame, DataFrame]:
    """(keys, kind, start, end) of the base spans, and of those that the method adds, of the
    rows (keys, text); rows of equal keys are one."""
    rows = docs.where(may_hold(F.col("text")))
    learnt = {n: rf"(?<![A-Za-z]){HEAD}{body}" for n, body in SHAPES.items()}
    found = space.write(matches(rows, keys, KINDS | learnt), "pii-matches")
    base = base_spans(found)
    seen = space.write(occurrences(found, base, keys), "pii-occurrences")
    pairs = space.write(seen.select("pattern", "shape", "instance").distinct(), "pii-pairs")
    secret = pairs.where((F.col("shape") == SHAPE_OF[SECRET]) & F.col("instance").rlike(SECRET_SEED)).select("instance", F.lit(NAMES.index(SECRET)).alias("kind"))
    seeds = space.write(base.select(F.col("found").alias("instance"), "kind").unionByName(secret).distinct(), "pii-seeds")
    good = patterns(pairs, seeds, space)
    best = good.groupBy("pattern", "shape").agg(F.max_by("kind", F.struct("score", -F.col("kind"))).alias("kind"))
    fits = F.element_at(F.array(*[F.lit(SHAPE_OF[k]) for k in NAMES]), F.col("kind") + 1) == F.col("shape")
    best = space.write(best.where(fits), "pii-best")
    more = seen.where("not base").join(_light(best), ["pattern", "shape"]).select(*keys, "kind", "start", "end").distinct()
    base, more = space.write(base.select(*keys, "kind", "start", "end"), "pii-base"), space.write(more, "pii-more")
    space.drop(found, seen, pairs, seeds, good, best)
    return base, more


def _mark() -> Column:
    """Tells rows of one doc_id apart by their text."""
    return F.xxhash64(F.coalesce("text", F.lit("")))


def listing(all_spans: Column) -> Column:
    name = lambda k: F.element_at(F.array(*[F.lit(x) for x in NAMES]), k + 1)
    return F.array_join(F.transform(all_spans, lambda s: F.concat_ws(":", name(s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def find(docs: DataFrame, space: Scratch | None = None) -> DataFrame:
    """doc_id, counts of base spans by kind, their digest, the listing of all spans, and
    n_more, the number of spans that the method adds."""
    space = space or Scratch(docs.sparkSession)
    base, more = spans(docs.select("doc_id", _mark().alias("mark"), "text"), ["doc_id", "mark"], space)
    both = base.withColumn("added", F.lit(False)).unionByName(more.withColumn("added", F.lit(True)))
    span = F.struct("kind", "start", "end")
    lists = both.groupBy(F.col("doc_id").alias("id"), F.col("mark").alias("of")).agg(F.array_sort(F.collect_list(F.when(~F.col("added"), span))).alias("base"), F.array_sort(F.collect_list(span)).alias("all"))
    none = F.array().cast("array<struct<kind:int,start:int,end:int>>")
    rows = docs.select("doc_id", _mark().alias("mark"), may_hold(F.col("text")).alias("may"))
    held = rows.where("may").join(lists, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("mark") == F.col("of")), "left")
    full = held.select("doc_id", F.coalesce("base", none).alias("base"), F.coalesce("all", none).alias("all"))
    full = full.unionByName(rows.where("not may").select("doc_id", none.alias("base"), none.alias("all")))
    counts = [F.size(F.filter("base", _is(i))).cast("long").alias(f"n_{k}") for i, k in enumerate(KINDS)]
    n_more = (F.size("all") - F.size("base")).cast("long").alias("n_more")
    return full.select("doc_id", *counts, F.sha2(listing(F.col("base")), 256).alias("base_sha256"), listing(F.col("all")).alias("spans"), n_more)


def _is(i: int) -> Callable[[Column], Column]:
    return lambda s: s["kind"] == i


def hidden(text: Column, marks: Column) -> Column:
    """The text with every span replaced by its kind in brackets.  ``marks`` are in order of
    start and know how far the spans before them reach: of overlapping spans the first
    one's mark stands, and all their characters go."""
    name = lambda k: F.upper(F.element_at(F.array(*[F.lit(x) for x in NAMES]), k + 1))

    def one(s: Column) -> Column:
        gap = F.substring(text, s["before"] + 1, s["start"] - s["before"])
        return F.when(s["start"] >= s["before"], F.concat(gap, F.lit("["), name(s["kind"]), F.lit("]"))).otherwise(F.lit(""))

    reach = F.array_max(F.transform(marks, lambda s: s["end"]))
    return F.concat(F.array_join(F.transform(marks, one), ""), F.substring(text, reach + 1, F.length(text)))


def redact(docs: DataFrame, space: Scratch | None = None) -> DataFrame:
    """The documents with every span replaced by its kind in brackets; n_chars follows.

    Texts without a digit or an @ pass by unchanged and unshuffled.
    """
    space = space or Scratch(docs.sparkSession)
    base, more = spans(docs.select("doc_id", _mark().alias("mark"), "text"), ["doc_id", "mark"], space)
    mine, marks, of, id_ = (own_name(docs, n) for n in ("mark", "marks", "of", "id"))
    so_far = Window.partitionBy("doc_id", "mark").orderBy("start", "end", "kind").rowsBetween(Window.unboundedPreceding, -1)
    each = base.unionByName(more).withColumn("before", F.coalesce(F.max("end").over(so_far), F.lit(0)))
    lists = each.groupBy(F.col("doc_id").alias(id_), F.col("mark").alias(of)).agg(F.array_sort(F.collect_list(F.struct("start", "end", "kind", "before"))).alias(marks))
    may = may_hold(F.col("text"))
    rows = docs.where(may).withColumn(mine, _mark())
    rows = rows.join(lists, F.col("doc_id").eqNullSafe(F.col(id_)) & (F.col(mine) == F.col(of)), "left")
    rows = rows.withColumn("text", F.when(F.col(marks).isNull(), F.col("text")).otherwise(hidden(F.col("text"), F.col(marks))))
    if "n_chars" in docs.columns:
        rows = rows.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return docs.where(~may).unionByName(rows.select(*docs.columns))
