"""Quality rules kept as a bitmask ledger.

Every rule is evaluated once per document. The ledger stores the measurements and one bit per failed rule;
a policy is a named set of bits, so a new policy version, or an ablation of it, reads the ledger and never the texts.
All of it is built from SQL functions.

Defined cases: a null text has no words and fails the word-count rule; repeated rows are judged row by row;
other columns of the input are kept where asked for and never clash, because the ledger is one struct column
until it is unpacked.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from patternengine.llm.common import table

SPACE = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
WINDOW = 5


def let(value: Column, body) -> Column:
    """Evaluate ``value`` once and use it several times in ``body``."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def repeated_words(words: Column, window: int = WINDOW) -> Column:
    """Words inside ``window``-word runs that occur twice or more in the same text.

    Runs are compared by a 64-bit hash. Their sorted (hash, position) list shows the repeated positions; a
    position covers ``window`` words less what the next repeated position covers. Near-linear in the text.
    """

    def covered(positions: Column) -> Column:
        step = F.transform(
            positions,
            lambda p, i: F.least(F.lit(window), F.coalesce(F.get(positions, i + 1) - p, F.lit(window))),
        )
        return F.aggregate(step, F.lit(0).cast("long"), lambda a, x: a + x)

    def twice(order: Column) -> Column:
        here = F.transform(
            order,
            lambda x, i: F.when((F.get(order, i - 1)["h"] == x["h"]) | (F.get(order, i + 1)["h"] == x["h"]), x["p"]),
        )
        return F.array_sort(F.filter(here, lambda p: p.isNotNull()))

    def count(runs: Column) -> Column:
        ordered = F.array_sort(F.transform(runs, lambda h, i: F.struct(h.alias("h"), i.alias("p"))))
        return F.when(F.size(F.array_distinct(runs)) == F.size(runs), F.lit(0).cast("long")).otherwise(
            let(let(ordered, twice), covered)
        )

    def runs(hashes: Column) -> Column:
        starts = F.sequence(F.lit(0), F.size(hashes) - window)
        return F.transform(starts, lambda i: F.xxhash64(*[F.get(hashes, i + k) for k in range(window)]))

    hashed = F.transform(words, lambda w: F.xxhash64(w))
    return F.when(F.size(words) < window, F.lit(0).cast("long")).otherwise(let(let(hashed, runs), count))


def duplicate_lines(text: Column) -> Column:
    lines = F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    return let(lines, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))


@dataclass(frozen=True)
class Rule:
    """A rule fails where ``fails`` holds for the measurements; ``bit`` is its fixed place in the ledger."""

    bit: int
    name: str
    fails: str


#: Places are never reused: a changed rule takes a new bit, so old ledgers stay readable.
RULES = (
    Rule(0, "few_words", "n_words < 10"),
    Rule(1, "repeated_runs", "100 * n_repeat_words > 20 * n_words"),
    Rule(2, "many_symbols", "10 * n_symbols > 3 * n_words"),
    Rule(3, "repeated_lines", "n_lines >= 4 and 2 * n_dup_lines > n_lines"),
    Rule(4, "word_length", "word_chars < 2 * n_words or word_chars > 20 * n_words"),
    Rule(5, "mostly_capitals", "2 * n_capitals > word_chars"),
    Rule(6, "no_sentence_ends", "n_words > 400 and n_stops = 0"),
)


@dataclass(frozen=True)
class Policy:
    """A version of the verdict: a document is rejected if it fails any rule in ``rules``."""

    version: str
    rules: tuple[str, ...]

    @property
    def mask(self) -> int:
        by_name = {r.name: r.bit for r in RULES}
        return sum(1 << by_name[n] for n in self.rules)


BASE = Policy("base", ("few_words", "repeated_runs"))
POLICIES = (
    BASE,
    Policy("v1", (*BASE.rules, "many_symbols", "repeated_lines", "word_length", "mostly_capitals")),
    Policy("strict", tuple(r.name for r in RULES)),
)
DEFAULT = POLICIES[1]
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_capitals", "n_stops")


def ledger(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns ``keep`` plus the measurements (long) and ``failed`` (long, one bit per failed rule).

    One narrow pass over the scan: no shuffle, no Python.
    """
    raw = F.coalesce(docs[text], F.lit(""))
    staged = docs.select(*[docs[k] for k in keep], raw.alias("_text"), words_of(docs[text]).alias("_words"))
    long = lambda c: c.cast("long")
    measured = staged.select(
        *keep,
        F.struct(
            long(F.size("_words")).alias("n_words"),
            long(F.aggregate("_words", F.lit(0), lambda a, w: a + F.length(w))).alias("word_chars"),
            long(F.length(F.regexp_replace("_text", f"[^{SYMBOLS}]+", ""))).alias("n_symbols"),
            duplicate_lines(F.col("_text")).alias("n_dup_lines"),
            repeated_words(F.col("_words")).alias("n_repeat_words"),
            long(F.size(F.split("_text", "\n"))).alias("n_lines"),
            long(F.length(F.regexp_replace("_text", r"[^\p{Lu}]+", ""))).alias("n_capitals"),
            long(F.length(F.regexp_replace("_text", r"[^.?!:;]+", ""))).alias("n_stops"),
        ).alias("_m"),
    ).select(*keep, *[F.col(f"_m.{m}").alias(m) for m in MEASURES])
    bits = [F.when(F.expr(r.fails), F.lit(1 << r.bit)).otherwise(F.lit(0)).cast("long") for r in RULES]
    failed = bits[0]
    for b in bits[1:]:
        failed = failed.bitwiseOR(b)
    return measured.withColumn("failed", failed)


def verdict(failed: Column, policy: Policy) -> Column:
    return failed.bitwiseAND(F.lit(policy.mask).cast("long")) == 0


def policy_report(book: DataFrame, policies: tuple[Policy, ...] = POLICIES) -> DataFrame:
    """One row per policy version: documents, kept and rejected. One pass, one row per task shuffled."""
    sums = [F.sum(verdict(F.col("failed"), p).cast("long")).alias(p.version) for p in policies]
    wide = book.agg(F.count(F.lit(1)).alias("n_docs"), *sums)
    pairs = ", ".join(f"'{p.version}', `{p.version}`" for p in policies)
    return wide.selectExpr("n_docs", f"stack({len(policies)}, {pairs}) as (version, kept)").select(
        "version", "n_docs", F.coalesce("kept", F.lit(0)).alias("kept"), (F.col("n_docs") - F.coalesce("kept", F.lit(0))).alias("rejected")
    )


def ablation(book: DataFrame, policy: Policy = DEFAULT) -> DataFrame:
    """For each rule of the policy: documents it fails, documents only it fails, kept without it.

    Documents are first counted by their bit pattern under the policy, at most 2**rules groups, then each
    rule reads the patterns.
    """
    mask = F.lit(policy.mask).cast("long")
    patterns = book.groupBy(F.col("failed").bitwiseAND(mask).alias("pattern")).agg(F.count(F.lit(1)).alias("n"))
    rows = F.explode(F.array(*[F.struct(F.lit(r.name).alias("rule"), F.lit(1 << r.bit).cast("long").alias("bit")) for r in RULES if r.name in policy.rules]))
    each = patterns.select("pattern", "n", rows.alias("r")).select("pattern", "n", "r.rule", "r.bit")
    has = F.col("pattern").bitwiseAND(F.col("bit")) != 0
    alone = F.col("pattern") == F.col("bit")
    return each.groupBy("rule").agg(
        F.coalesce(F.sum(F.when(has, F.col("n"))), F.lit(0)).alias("fails"),
        F.coalesce(F.sum(F.when(alone, F.col("n"))), F.lit(0)).alias("fails_alone"),
        F.coalesce(F.sum(F.when(alone | (F.col("pattern") == 0), F.col("n"))), F.lit(0)).alias("kept_without"),
    )


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    book = ledger(table(spark, sf_dir, "documents"))
    base_failed = ~verdict(F.col("failed"), BASE)
    return book.select(
        "doc_id", *MEASURES[:5], base_failed.alias("base_failed"), verdict(F.col("failed"), DEFAULT).alias("kept"), "failed"
    )


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str, policy: Policy = DEFAULT) -> DataFrame:
    """The rows of ``docs`` that the policy keeps, unchanged, whatever their columns are called."""
    whole = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs["text"].alias("text"))
    return ledger(whole, keep=("row",)).where(verdict(F.col("failed"), policy)).select("row.*")
