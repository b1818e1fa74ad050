"""Quality rules as a bitmask ledger (DataFrame functions only).

``measure`` reads every text once; ``ledger`` turns the measurements into one failure bit a rule;
versioned policies are masks over these bits, and ablations are bit counts, so neither reads a text.

Defined cases: a null or blank text has no words, measures zero and fails ``few_words``; ties and
repeated rows are independent rows; further columns pass through ``ledger`` and ``apply_policy``.
Windows are compared by 64-bit hashes within one text.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .stage import has, settle

BLANKS = " \t\n\u000b\f\r"
SPLIT = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
MEASURES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_capitals", "n_exclaims")


@dataclass(frozen=True)
class Rule:
    """A bit is set where ``fails`` (SQL over the measurements) holds."""

    bit: int
    name: str
    fails: str


RULES = (
    Rule(0, "few_words", "n_words < 10"),
    Rule(1, "repeated_windows", "100 * n_repeat_words > 20 * n_words"),
    Rule(2, "symbols", "10 * n_symbols > n_words"),
    Rule(3, "repeated_lines", "n_lines >= 4 AND 2 * n_dup_lines > n_lines"),
    Rule(4, "word_length", "n_words > 0 AND (word_chars < 2 * n_words OR word_chars > 25 * n_words)"),
    Rule(5, "capitals", "n_words > 0 AND 2 * n_capitals > word_chars"),
    Rule(6, "exclamations", "2 * n_exclaims > n_words"),
)
BASE = ("few_words", "repeated_windows")
#: Versioned policies: the rules whose failure rejects a document.
POLICIES = {
    "base-1": BASE,
    "prose-1": tuple(r.name for r in RULES),
    "layout-1": ("few_words", "repeated_windows", "repeated_lines", "symbols"),
}


def count_of(text: Column, characters: str) -> Column:
    return F.length(text) - F.length(F.translate(text, characters, ""))


def measure(docs: DataFrame) -> DataFrame:
    """All columns of ``docs`` and the measurements (long)."""
    has(docs, "text")
    clash = [c for c in docs.columns if c in MEASURES or c.startswith("_q_")]
    text = F.coalesce(F.col("text"), F.lit(""))
    keep = [F.col(c) for c in docs.columns if c not in clash]
    base = docs.select(*keep, text.alias("_q_text"), F.btrim(text, F.lit(BLANKS)).alias("_q_trim"))
    base = base.withColumn("_q_w", F.when(F.col("_q_trim") == "", F.array().cast("array<string>")).otherwise(F.split("_q_trim", SPLIT)))
    n = F.size("_q_w")
    window = F.transform(F.sequence(F.lit(1), n - 4), lambda i: F.xxhash64(*(F.element_at("_q_w", i + j) for j in range(5))))
    base = base.withColumn("_q_h", F.when(n >= 5, window).otherwise(F.array().cast("array<bigint>")))
    base = base.withColumn("_q_lines", F.filter(F.split("_q_text", "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != ""))
    twice = F.size(F.array_distinct("_q_h")) < F.size("_q_h")
    ranked = F.when(twice, F.sort_array(F.transform("_q_h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))))
    base = base.withColumn("_q_s", ranked)
    near = lambda p, j: (F.get("_q_s", j - 1)["h"] == p["h"]) | (F.get("_q_s", j + 1)["h"] == p["h"])
    again = F.filter(F.transform("_q_s", lambda p, j: F.when(F.coalesce(near(p, j), F.lit(False)), p["i"])), lambda i: i.isNotNull())
    base = base.withColumn("_q_r", F.when(F.col("_q_s").isNotNull(), F.sort_array(again)).otherwise(F.array().cast("array<int>")))
    start = F.struct(F.lit(0).alias("n"), F.lit(0).alias("reach"))
    step = lambda a, i: F.struct((a["n"] + i + 5 - F.greatest(a["reach"], i)).alias("n"), (i + 5).alias("reach"))
    kept = F.col("_q_trim")
    values = {
        "n_words": F.size("_q_w"),
        "word_chars": F.length(F.translate(kept, BLANKS, "")),
        "n_symbols": count_of(kept, SYMBOLS),
        "n_lines": F.size("_q_lines"),
        "n_dup_lines": F.size("_q_lines") - F.size(F.array_distinct("_q_lines")),
        "n_repeat_words": F.aggregate("_q_r", start, step, lambda a: a["n"]),
        "n_capitals": count_of(kept, CAPITALS),
        "n_exclaims": count_of(kept, "!"),
    }
    return base.select(*keep, *(v.cast("long").alias(k) for k, v in values.items()))


def mask_of(names, rules=RULES) -> int:
    bits = {r.name: r.bit for r in rules}
    return sum(1 << bits[n] for n in set(names))


def ledger(docs: DataFrame, rules=RULES) -> DataFrame:
    """``measure`` and ``failed_bits``: bit b is set where the rule of bit b fails."""
    bits = sum((F.when(F.expr(r.fails), F.lit(1 << r.bit)).otherwise(F.lit(0)).cast("long") for r in rules[1:]), F.when(F.expr(rules[0].fails), F.lit(1 << rules[0].bit)).otherwise(F.lit(0)).cast("long"))
    return measure(docs).withColumn("failed_bits", bits)


def passes(policy: str | int, rules=RULES) -> Column:
    """Whether a ledger row passes a policy: its name or a mask of bits."""
    mask = policy if isinstance(policy, int) else mask_of(POLICIES[policy], rules)
    return F.col("failed_bits").bitwiseAND(F.lit(mask).cast("long")) == 0


def ablations(entries: DataFrame, policy: str | int = "prose-1", rules=RULES) -> DataFrame:
    """For each rule of a policy: rows failing it, rows failing it alone, rows kept with and without it. One pass, one shuffle of a row a task."""
    mask = policy if isinstance(policy, int) else mask_of(POLICIES[policy], rules)
    own = F.col("failed_bits").bitwiseAND(F.lit(mask).cast("long"))
    used = [r for r in rules if mask >> r.bit & 1]
    counts = [F.count_if(own == 0).alias("kept"), F.count(F.lit(1)).alias("n")]
    for r in used:
        counts += [F.count_if(own.bitwiseAND(F.lit(1 << r.bit).cast("long")) != 0).alias(f"f{r.bit}"), F.count_if(own == (1 << r.bit)).alias(f"o{r.bit}")]
    one = entries.agg(*counts)
    rows = F.array(*(F.struct(F.lit(r.name).alias("rule"), F.col(f"f{r.bit}").alias("n_failed"), F.col(f"o{r.bit}").alias("n_failed_alone"), F.col("kept").alias("n_kept"), (F.col("kept") + F.col(f"o{r.bit}")).alias("n_kept_without"), F.col("n").alias("n_rows")) for r in used))
    return one.select(F.inline(rows))


def apply_policy(docs: DataFrame, policy: str | int = "prose-1") -> DataFrame:
    """The documents a policy keeps, in their own columns.

    The ledger is written first: a policy reads its bits, never a text, and the optimizer cannot push the filter into the rules.
    """
    own = {c: f"_own_{i}" for i, c in enumerate(docs.columns)}
    rows = docs.select(*(F.col(f"`{c}`").alias(o) for c, o in own.items()), F.col("text"))
    numbered = settle(ledger(rows).drop("text"), "ledger")
    return numbered.where(passes(policy)).select(*(F.col(o).alias(c) for c, o in own.items()))


def digest(docs: DataFrame, policy: str = "prose-1") -> DataFrame:
    """The fixed columns of the operator's query, and the ledger's bits."""
    rows = ledger(docs.select("doc_id", "text"))
    base_failed = ~passes(mask_of(BASE))
    return rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base_failed.alias("base_failed"), (passes(policy) & ~base_failed).alias("kept"), "failed_bits")
