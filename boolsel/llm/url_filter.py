"""URL filter: rules by host and path, and logistic regression where no rule fits.

Host and path are cut from the url by built-in functions. A rule names a host and the start of a
path; it fits that host and its subdomains, and the longest one that fits decides. Urls without a
rule are judged by a logistic regression on hashed character n-grams of host and path: the
n-grams of each length are hashed to a fixed number of slots, and a url's score is the mean weight
of its slots plus a constant. The model is fitted by plain gradient steps, all inside one expression
over one row that holds a small labelled table and its inverted form, the rows of each slot; one
number per slot reaches the driver.

The labelled table is bounded (``LABELLED`` rows, smallest digests of the url first), so it fits in
a row and fitting costs the same at every size; judging covers every row in one pass without a
shuffle.

Defined results: a null url or one without ``://`` has an empty host and path and gets the
constant's verdict; repeated urls are judged alike; an empty or one-sided labelled table gives a
model that lets everything pass or blocks everything, as its labels say; an empty table gives an
empty result. The columns given come first under the names they have, those added follow, with the
prefix ``u_``.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import exp

from pyspark.sql import Column, DataFrame, functions as F

from boolsel.llm.columns import extended

#: Slots of the hashed features, n-gram lengths, gradient steps, their length and the ridge.
SLOTS, GRAMS, STEPS, RATE, RIDGE = 512, (3, 4), 24, 40.0, 1e-4
LABELLED = 2000


@dataclass(frozen=True)
class UrlRule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


def host_of(url: Column) -> Column:
    """What follows the first ``://`` up to a slash, question mark, hash or the end, A-Z lower-cased."""
    rest = F.substring(url, F.instr(url, "://") + 3, F.length(url))
    host = F.regexp_extract(rest, "^([^/?#]*)", 1)
    lowered = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.when(F.instr(url, "://") > 0, lowered).otherwise(F.lit(""))


def path_of(url: Column) -> Column:
    """What follows the host up to a question mark, hash or the end."""
    rest = F.substring(url, F.instr(url, "://") + 3, F.length(url))
    return F.when(F.instr(url, "://") > 0, F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)).otherwise(F.lit(""))


def with_rules(pages: DataFrame, rules: tuple[UrlRule, ...], url: str = "url") -> DataFrame:
    """``pages`` with u_host, u_path and u_rule, the longest rule that fits (its text and verdict) or null.

    The rules are a list that the caller writes, tested longest first within the row; no join.
    """
    return extended(pages, [url], lambda p: _with_rules(p, rules, url))


def _with_rules(pages: DataFrame, rules: tuple[UrlRule, ...], url: str) -> DataFrame:
    rows = pages.withColumn("u_host", host_of(F.col(f"`{url}`"))).withColumn("u_path", path_of(F.col(f"`{url}`")))
    chosen = F.lit(None).cast("struct<text string, verdict string>")
    for r in sorted(rules, key=lambda r: (len(r.text), r.text)):
        inside = (F.col("u_host") == r.host) | F.col("u_host").endswith(f".{r.host}")
        fits = inside & F.col("u_path").startswith(r.path)
        chosen = F.when(fits, F.struct(F.lit(r.text).alias("text"), F.lit(r.verdict).alias("verdict"))).otherwise(chosen)
    return rows.withColumn("u_rule", chosen)


def _summed(slots: Column, weights: Column) -> Column:
    return F.aggregate(slots, F.lit(0.0), lambda acc, s: acc + F.get(weights, s))


def slots_of(host: Column, path: Column) -> Column:
    """The slots of the n-grams of host and path, repeats included; ends of either are marked. Linear in the url."""
    text = F.concat(F.lit("^"), host, F.lit("$"), path, F.lit("$"))
    grams = F.concat(*[F.regexp_extract_all(text, F.lit(f"(?s)(?=(.{{{n}}}))"), F.lit(1)) for n in GRAMS])
    return F.transform(grams, lambda g: F.pmod(F.xxhash64(g), F.lit(SLOTS)).cast("int"))


def labelled_from_rules(ruled: DataFrame, bound: int = LABELLED) -> DataFrame:
    """A small labelled table (u_host, u_path, y): urls that a rule decides, y = 1 for block.

    One row to a distinct host and path; the ``bound`` smallest digests are taken.
    """
    rows = ruled.where("u_rule is not null").groupBy("u_host", "u_path").agg(F.max((F.col("u_rule.verdict") == "block").cast("int")).alias("y"))
    return rows.orderBy(F.md5(F.concat("u_host", F.lit(" "), "u_path")), "u_host", "u_path").limit(bound)


@dataclass(frozen=True)
class UrlModel:
    weights: tuple[float, ...]
    constant: float

    def score(self, host: Column, path: Column) -> Column:
        """The log odds of block."""
        written = F.split(F.lit(",".join(map(repr, self.weights))), ",")  # one literal, folded to an array before the scan
        slots = slots_of(host, path)
        return self.constant + _summed(slots, written.cast("array<double>")) / F.greatest(F.size(slots), F.lit(1))


def _table(labelled: DataFrame) -> DataFrame:
    """One row: ``rows``, the labels and slots of the labelled table, and ``of_slot``, for each slot the rows it is in, with its share of their slots."""
    rows = labelled.select("y", slots_of(F.col("u_host"), F.col("u_path")).alias("s"))
    whole = rows.agg(F.sort_array(F.collect_list(F.struct("s", "y"))).alias("rows"))
    each = whole.select(F.posexplode("rows").alias("row", "r")).select("row", F.explode("r.s").alias("slot"), F.size("r.s").alias("n"))
    shares = each.groupBy("slot", "row").agg((F.count("*") / F.first("n")).alias("share"))
    lists = shares.groupBy("slot").agg(F.sort_array(F.collect_list(F.struct("row", "share"))).alias("l"))
    every = labelled.sparkSession.range(SLOTS).select(F.col("id").cast("int").alias("slot")).join(lists, "slot", "left")
    empty = F.expr("cast(array() as array<struct<row int, share double>>)")
    inverted = every.agg(F.transform(F.sort_array(F.collect_list(F.struct("slot", F.coalesce("l", empty).alias("l")))), lambda x: x["l"]).alias("of_slot"))
    both = whole.unionByName(inverted, allowMissingColumns=True)
    return both.agg(F.first("rows", True).alias("rows"), F.first("of_slot", True).alias("of_slot"))


def _fitted(rows: Column, of_slot: Column, steps: int) -> Column:
    """Weights and constant after so many full gradient steps, as one expression."""
    total = F.greatest(F.size(rows), F.lit(1))

    def step(state: Column, _: Column) -> Column:
        odds = lambda r: state["constant"] + _summed(r["s"], state["weights"]) / F.greatest(F.size(r["s"]), F.lit(1))
        off = F.transform(rows, lambda r: 1 / (1 + F.exp(-odds(r))) - r["y"])

        def moved(off: Column) -> Column:
            slope = lambda l: F.round(F.aggregate(l, F.lit(0.0), lambda a, x: a + F.get(off, x["row"]) * x["share"]), 9)  # noqa: E731, E741
            weight = lambda l, k: F.get(state["weights"], k) - RATE * SLOTS / 16 * (slope(l) / total + RIDGE * F.get(state["weights"], k) / SLOTS)  # noqa: E731, E741
            lean = F.round(F.aggregate(off, F.lit(0.0), lambda a, x: a + x), 9)
            return F.struct(F.transform(of_slot, weight).alias("weights"), (state["constant"] - 4.0 * lean / total).alias("constant"))

        # A lambda's variable is computed once, so the errors of all rows are the only element of an array.
        return F.transform(F.array(off), moved)[0]

    start = F.struct(F.array_repeat(F.lit(0.0), SLOTS).alias("weights"), F.lit(0.0).alias("constant"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, step)


def fit(labelled: DataFrame, steps: int = STEPS) -> UrlModel:
    """Logistic regression by full gradient steps over a bounded table (u_host, u_path, y), in one job."""
    made = _table(labelled).select("rows", _fitted(F.col("rows"), F.col("of_slot"), steps).alias("model"))
    ones = F.aggregate("rows", F.lit(0), lambda a, r: a + r["y"].cast("int"))
    total, ones, weights, constant = made.select(F.size("rows"), ones, "model.weights", "model.constant").first()
    if not total or ones in (0, total):
        return UrlModel((0.0,) * SLOTS, 30.0 if total and ones else -30.0)
    return UrlModel(tuple(round(w, 9) for w in weights), round(constant, 9))


def judge(pages: DataFrame, rules: tuple[UrlRule, ...], model: UrlModel | None = None, url: str = "url") -> DataFrame:
    """``pages`` with u_host, u_path, u_rule and u_verdict: the rule's verdict, else the model's.

    Without a model, one is fitted to a bounded table of the urls that the rules decide.
    """

    def judged(p: DataFrame) -> DataFrame:
        ruled = _with_rules(p, rules, url)
        learned = model or fit(labelled_from_rules(ruled.select("u_host", "u_path", "u_rule")))
        verdict = F.when(learned.score(F.col("u_host"), F.col("u_path")) > 0, "block").otherwise("allow")
        return ruled.withColumn("u_verdict", F.coalesce(F.col("u_rule.verdict"), verdict))

    return extended(pages, [url], judged)


def probability(odds: float) -> float:
    return 1 / (1 + exp(-odds))
