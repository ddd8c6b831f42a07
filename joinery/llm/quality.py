"""Quality rules as a ledger: every rule is evaluated once, its failure is a bit, its measurement is kept.

Policies are sets of rules with a version; a verdict is the ledger's bits masked by the policy, so a new policy or an
ablation never reads a text again. All of it is DataFrame functions over one row at a time: no shuffle, no Python.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from joinery.llm.common import as_struct, from_struct, numbered, place

#: Rules in the order of their bits: (name, measurement it reads, fails when).
RULES: list[tuple[str, str]] = [
    ("few_words", "n_words < 10"),
    ("repeated_windows", "100 * n_repeat_words > 20 * n_words"),
    ("many_symbols", "100 * n_symbols > 10 * n_words AND n_symbols > 2"),
    ("repeated_lines", "10 * n_dup_lines > 3 * n_lines AND n_dup_lines > 2"),
    ("odd_word_length", "word_chars < 2 * n_words OR word_chars > 20 * n_words"),
    ("shouting", "n_exclaims * 4 > n_words AND n_exclaims > 2"),
]
BIT = {name: 1 << k for k, (name, _) in enumerate(RULES)}
#: Versions of the policy: the rules that reject.
POLICIES: dict[str, list[str]] = {
    "v1": ["few_words", "repeated_windows"],
    "v2": ["few_words", "repeated_windows", "many_symbols", "repeated_lines", "odd_word_length", "shouting"],
}
MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_exclaims"]
#: Characters between words, and those that count as symbols.
SPACES, SYMBOLS = " \t\n\x0b\x0c\r", "#*$%&|<>"


def _count_of(text: Column, characters: str) -> Column:
    return F.length(text) - F.length(F.translate(text, characters, ""))


def _measured(docs: DataFrame, text: str, key: str) -> DataFrame:
    rows = numbered(docs).select(F.col(place(docs, key)).alias("doc_id"), F.coalesce(F.col(place(docs, text)).cast("string"), F.lit("")).alias("text"))
    flat = F.translate("text", SPACES[1:], " " * (len(SPACES) - 1))
    lines = F.filter(F.split("text", "\n", -1), lambda x: F.length(F.translate(x, SPACES, "")) > 0)
    rows = rows.select(
        "doc_id",
        F.filter(F.split(flat, " ", -1), lambda w: w != "").alias("words"),
        F.length(F.translate("text", SPACES, "")).cast("long").alias("word_chars"),
        _count_of(F.col("text"), SYMBOLS).cast("long").alias("n_symbols"),
        _count_of(F.col("text"), "!").cast("long").alias("n_exclaims"),
        lines.alias("lines"),
    )
    n = 5
    starts = F.sequence(F.lit(0), F.size("words") - n)
    prints = F.when(F.size("words") > n, F.transform(starts, lambda i: F.xxhash64(*(F.get("words", i + k) for k in range(n)))))
    rows = rows.select(
        "doc_id", "word_chars", "n_symbols", "n_exclaims",
        F.size("words").cast("long").alias("n_words"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        prints.alias("prints"),
    )
    again = F.when(F.size(F.array_distinct("prints")) < F.size("prints"), F.array_sort(F.transform("prints", lambda h, i: F.struct(h.alias("h"), i.alias("i")))))
    rows = rows.withColumn("ranked", again).drop("prints")
    twice = F.filter("ranked", lambda x, j: ((j > 0) & (x["h"] == F.get("ranked", j - 1)["h"])) | F.coalesce(x["h"] == F.get("ranked", j + 1)["h"], F.lit(False)))
    rows = rows.withColumn("at", F.array_sort(F.transform(twice, lambda x: x["i"]))).drop("ranked")
    covered = F.aggregate(
        F.transform("at", lambda i, j: F.when(j == 0, F.lit(n)).otherwise(F.least(F.lit(n), i - F.get("at", j - 1)))),
        F.lit(0).cast("long"), lambda total, x: total + x,
    )
    return rows.select("doc_id", *(F.coalesce(covered, F.lit(0)).cast("long").alias(c) if c == "n_repeat_words" else F.col(c) for c in MEASURES))


def ledger(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, every measurement, and `failed`, the bits of all rules that the text fails.

    A null or empty text has no words and fails few_words; a null id stays null; repeated rows each get a row; an
    empty table gives none. Other columns are not read, so their names cannot clash.
    """
    bits = F.lit(0).cast("long")
    for name, fails in RULES:
        bits = bits.bitwiseOR(F.when(F.expr(fails), F.lit(BIT[name]).cast("long")).otherwise(F.lit(0).cast("long")))
    # filters on the bits must stay above the measurements: pushed below, they would repeat them once for every use
    return _measured(docs, text, key).withColumn("failed", F.when(F.monotonically_increasing_id() >= 0, bits))


def mask(policy: str, without: str | None = None) -> int:
    return sum(BIT[r] for r in POLICIES[policy] if r != without)


def kept(failed: Column | str, policy: str) -> Column:
    """The verdict of a policy version on a ledger's bits."""
    column = F.col(failed) if isinstance(failed, str) else failed
    return column.bitwiseAND(F.lit(mask(policy)).cast("long")) == 0


def ablation(entries: DataFrame, policy: str) -> DataFrame:
    """For each rule of a policy: texts failing it, failing it alone, and kept if it were left out; one pass over bits."""
    whole = mask(policy)
    failed = F.col("failed").bitwiseAND(F.lit(whole).cast("long"))
    sums = []
    for rule in POLICIES[policy]:
        bit, rest = F.lit(BIT[rule]).cast("long"), F.lit(mask(policy, rule)).cast("long")
        sums.append(F.struct(F.lit(rule).alias("rule"), F.sum((failed.bitwiseAND(bit) != 0).cast("long")).alias("n_failed"), F.sum((failed == bit).cast("long")).alias("n_only"), F.sum((failed.bitwiseAND(rest) == 0).cast("long")).alias("n_kept_without")))
    return entries.agg(F.array(*sums).alias("r")).select(F.explode("r").alias("r")).select("r.*")


def apply_rules(docs: DataFrame, policy: str = "v2", text: str = "text") -> DataFrame:
    """docs without the rows that the policy rejects, all columns kept; verdicts are made in the row itself.

    A row travels as a struct, so columns of any names pass through.
    """
    rows, own = as_struct(docs, text)
    entries = ledger(rows.select("_row", F.col(f"_row._{own}").alias("text")), "text", "_row")
    return from_struct(entries.where(kept("failed", policy)), docs.columns, "doc_id")
