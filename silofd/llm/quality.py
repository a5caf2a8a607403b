"""Quality rules as a bitmask ledger, in DataFrame functions only.

``ledger`` evaluates every rule once per document and stores measurements and one ``failure_bits`` long. A policy is a
named set of rules, hence a mask: ``apply_policy`` and ``ablation`` work on the ledger by bit operations alone and never
read texts again.

Semantics. Words are runs without ``[\\x20\\x09-\\x0D]``; null text is empty: no words, which fails ``too_short``. Lines are cut
at line feeds and count when they hold a word. Three-word windows are compared by 64-bit hash within one document. All
measures cover whole texts. Rows with null ids and repeated rows are judged like any other. Columns other than id and
text are not read by ``ledger``; ``kept_rows`` passes all columns and needs none of its own names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

SYMBOLS = "#*$%&|<>"
_BLANKS = "\x20\x09\x0a\x0b\x0c\x0d"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_marks", "n_upper", "n_lower"]

# Rules by bit. Each is SQL over the measures, true where the document fails. Whole-number forms keep them exact.
RULES = {
    "too_short": "n_words < 50",
    "repeated_windows": "100 * n_repeat_words > 50 * n_words",
    "symbols": "10 * n_symbols > 2 * n_words",
    "exclamation": "10 * n_marks > 3 * n_words",
    "shouting": "10 * n_upper > 6 * (n_upper + n_lower) AND n_upper >= 50",
    "duplicate_lines": "10 * n_dup_lines > 5 * n_lines AND n_lines >= 3",
    "word_length": "n_words > 0 AND (word_chars < 2 * n_words OR word_chars > 20 * n_words)",
}
BASE = ("too_short", "repeated_windows")
POLICIES = {"base-1": BASE, "web-1": (*BASE, "symbols", "shouting"), "web-2": tuple(RULES)}
CURRENT = "web-2"


def bit(rule: str) -> int:
    return 1 << list(RULES).index(rule)


def mask(rules: tuple[str, ...] | str) -> int:
    """The mask of a policy name or of some rules."""
    return sum(map(bit, POLICIES[rules] if isinstance(rules, str) else rules))


def _count(text: Column, characters: str) -> Column:
    return (F.length(text) - F.length(F.translate(text, characters, ""))).cast("long")


def measured(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """``_in``, a struct of the columns of ``keep`` (all if None), and ``_m``, a struct of MEASURES; no name of the input can clash."""
    kept = ["_in"]
    text = F.coalesce(F.col(f"`{text_col}`"), F.lit(""))
    split = docs.select(F.struct(*[F.col(f"`{c}`") for c in (docs.columns if keep is None else keep)]).alias("_in"), text.alias("_text"), F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "").alias("_words"))
    blank = F.lit(_BLANKS)
    counted = split.select(
        *kept,
        F.size("_words").cast("long").alias("n_words"),
        F.length(F.array_join("_words", "")).cast("long").alias("word_chars"),
        _count(F.col("_text"), SYMBOLS).alias("n_symbols"),
        _count(F.col("_text"), "!").alias("n_marks"),
        _count(F.col("_text"), _UPPER).alias("n_upper"),
        _count(F.col("_text"), _LOWER).alias("n_lower"),
        F.filter(F.split("_text", "\n"), lambda x: F.btrim(x, blank) != "").alias("_lines"),
        F.when(F.size("_words") >= 3, F.transform(F.sequence(F.lit(0), F.size("_words") - 3), lambda i: F.xxhash64(F.get("_words", i), F.get("_words", i + 1), F.get("_words", i + 2)))).otherwise(F.array().cast("array<bigint>")).alias("_windows"),
    )
    counts = ["n_words", "word_chars", "n_symbols", "n_marks", "n_upper", "n_lower"]
    repeated = F.size(F.array_distinct("_windows")) < F.size("_windows")
    # windows sorted by (hash, place): a window occurs again iff a neighbour has its hash
    ordered = F.when(repeated, F.sort_array(F.transform("_windows", lambda h, i: F.struct(h.alias("h"), i.alias("p")))))
    lines = counted.select(*kept, *counts, F.size("_lines").cast("long").alias("n_lines"), (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"), ordered.alias("_o"))
    again = F.filter("_o", lambda x, i: F.coalesce(x["h"] == F.get("_o", i - 1)["h"], F.lit(False)) | F.coalesce(x["h"] == F.get("_o", i + 1)["h"], F.lit(False)))
    places = lines.select(*kept, *counts, "n_lines", "n_dup_lines", F.array_sort(F.transform(again, lambda x: x["p"])).alias("_p"))
    # a repeated window adds the words up to the next repeated window, three at most
    covered = F.aggregate(F.transform("_p", lambda p, i: F.least(F.lit(3), F.coalesce(F.get("_p", i + 1) - p, F.lit(3)))), F.lit(0).cast("long"), lambda a, x: a + x)
    done = places.select(*kept, *counts, "n_lines", "n_dup_lines", F.coalesce(covered, F.lit(0).cast("long")).alias("n_repeat_words"))
    return done.select(*kept, F.struct(*MEASURES).alias("_m"))


def failure_bits() -> Column:
    """Over a struct column ``_m`` of measures."""
    bits = F.lit(0).cast("long")
    for name, rule in RULES.items():
        for m in sorted(MEASURES, key=len, reverse=True):
            rule = rule.replace(m, f"_m.{m}")
        bits = bits.bitwiseOR(F.when(F.expr(rule), F.lit(bit(name))).otherwise(F.lit(0)).cast("long"))
    return bits


def passes(bits: Column, policy: str = CURRENT) -> Column:
    return bits.bitwiseAND(mask(policy)) == 0


def ledger(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, the measures, failure_bits: evaluated once and stored in the shared folder. Policies then filter a narrow
    table; over the unstored expressions a filter would be pushed down and evaluate the measures many times over."""
    return written(measured(docs, text_col, [id_col]).select("_in.*", "_m.*", failure_bits().alias("failure_bits")), "quality-ledger")


def apply_policy(entries: DataFrame, policy: str = CURRENT) -> DataFrame:
    """Adds kept and the policy's version."""
    return entries.withColumn("kept", passes(F.col("failure_bits"), policy)).withColumn("policy", F.lit(policy))


def kept_rows(docs: DataFrame, policy: str = CURRENT, text_col: str = "text") -> DataFrame:
    """The documents that pass, all columns."""
    # the row number is a barrier: without it the optimizer pushes the filter below and evaluates every measure anew inside each other
    judged = measured(docs, text_col).withColumns({"_bits": failure_bits(), "_row": F.monotonically_increasing_id()})
    return judged.where(passes(F.col("_bits"), policy) & (F.col("_row") >= 0)).select("_in.*")


def ablation(entries: DataFrame, policy: str = CURRENT) -> DataFrame:
    """Per rule of the policy: documents failing it, failing nothing else, and kept if it were left out. One pass, one row per task and rule shuffled."""
    rules, whole = POLICIES[policy], mask(policy)
    bits = F.col("failure_bits").bitwiseAND(whole)
    aggs = [F.count(F.lit(1)).alias("n"), F.count_if(bits == 0).alias("kept")]
    for r in rules:
        aggs += [F.count_if(bits.bitwiseAND(bit(r)) != 0).alias(f"{r}_f"), F.count_if(bits == bit(r)).alias(f"{r}_o")]
    total = entries.agg(*aggs)
    rows = F.array(*[F.struct(F.lit(r).alias("rule"), F.col(f"{r}_f").alias("failing"), F.col(f"{r}_o").alias("only_this"), (F.col("kept") + F.col(f"{r}_o")).alias("kept_without")) for r in rules])
    return total.select(F.explode(rows).alias("r"), "n").select("r.*", F.col("n").alias("documents"))
