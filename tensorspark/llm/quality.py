"""Quality rules as a bitmask ledger, with DataFrame functions alone.

Every rule is evaluated once for each document: the ledger keeps what was measured
and one long with a bit for each failed rule. Policies are versioned masks over
those bits, so a new policy or an ablation reads the ledger, never the texts.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Words of a repeated passage.
WINDOW = 5


def _rules() -> dict[str, Column]:
    n, per = F.col("n_words"), lambda x, y: F.col(x) * 100 > y * F.col("n_words")
    return {
        "too_few_words": n < 10,
        "repeated_words": F.col("n_repeat_words") * 100 > n * 20,
        "too_many_words": n > 100_000,
        "mean_word_length": (n > 0) & ((F.col("word_chars") < n * 2) | (F.col("word_chars") > n * 15)),
        "many_symbols": per("n_symbols", 50),
        "duplicate_lines": (F.col("n_lines") > 1) & (F.col("n_dup_lines") * 100 > F.col("n_lines") * 50),
        "few_letters": F.col("n_letters") * 100 < F.col("word_chars") * 50,
        "shouting": F.col("n_upper") * 100 > F.col("n_letters") * 70,
    }


@dataclass(frozen=True)
class Policy:
    """A version of the rules that reject a document."""

    version: str
    rules: tuple[str, ...]

    @property
    def mask(self) -> int:
        names = list(_rules_names())
        return sum(1 << names.index(r) for r in self.rules)


def _rules_names() -> tuple[str, ...]:
    return ("too_few_words", "repeated_words", "too_many_words", "mean_word_length", "many_symbols", "duplicate_lines", "few_letters", "shouting")


BASE = Policy("base", ("too_few_words", "repeated_words"))
STANDARD = Policy("standard-1", ("too_few_words", "repeated_words", "mean_word_length", "many_symbols", "duplicate_lines", "few_letters", "shouting"))


def _measures(text: Column) -> list[list[tuple[str, Column]]]:
    """Columns by layer; each layer reads the one before, so that no array is made twice."""
    lit, col = F.lit, F.col
    clean = F.coalesce(text, lit(""))
    words = F.filter(F.split(clean, r"[\x20\x09-\x0D]+"), lambda w: w != "")
    lines = F.filter(F.split(clean, "\n"), lambda s: s.rlike(r"[^\x20\x09-\x0D]"))
    # the window that begins at word i; words hold no white space, so a blank parts them
    windows = F.when(
        F.size("words") >= WINDOW,
        F.transform(F.sequence(lit(0), F.size("words") - WINDOW), lambda i: F.struct(F.array_join(F.slice(col("words"), i + 1, WINDOW), " ").alias("w"), i.alias("i"))),
    ).otherwise(F.expr("cast(array() as array<struct<w: string, i: int>>)"))
    # neighbours in sorted order that are equal: both begin a window found twice or more
    ordered = col("sorted")
    twice = F.when(
        F.size("sorted") > 1,
        F.filter(
            F.transform(
                F.sequence(lit(0), F.size("sorted") - 1),
                lambda k: F.when(
                    ((k > 0) & (F.get(ordered, k - 1)["w"] == F.get(ordered, k)["w"])) | ((k < F.size("sorted") - 1) & (F.get(ordered, k + 1)["w"] == F.get(ordered, k)["w"])),
                    F.get(ordered, k)["i"],
                ),
            ),
            lambda i: i.isNotNull(),
        ),
    ).otherwise(F.expr("cast(array() as array<int>)"))
    starts = col("starts")
    covered = F.when(
        F.size("starts") > 0,
        F.aggregate(
            F.sequence(lit(0), F.size("starts") - 1),
            lit(0).cast("long"),
            lambda acc, k: acc + F.when(k < F.size("starts") - 1, F.least(lit(WINDOW), F.get(starts, k + 1) - F.get(starts, k))).otherwise(lit(WINDOW)).cast("long"),
        ),
    ).otherwise(lit(0).cast("long"))
    # runs, not single characters, are taken out: a match for each word is enough
    count = lambda pattern: (F.length(clean) - F.length(F.regexp_replace(clean, pattern, ""))).cast("long")
    return [
        [("words", words), ("lines", lines), ("n_symbols", count(r"[#*$%&|<>]+")), ("n_letters", count(r"\p{L}+")), ("n_upper", count(r"\p{Lu}+"))],
        [("n_words", F.size("words").cast("long")), ("word_chars", F.length(F.array_join("words", "")).cast("long")), ("n_lines", F.size("lines").cast("long")), ("n_dup_lines", (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long")), ("sorted", F.sort_array(windows))],
        [("starts", F.sort_array(twice))],
        [("n_repeat_words", covered)],
    ]


def ledger(docs: DataFrame) -> DataFrame:
    """doc_id, the measurements and fail_bits for every row.

    A null text has no words, lines or symbols. Repeated rows get a row each; an
    empty table gives no rows; further columns are not read.
    """
    out = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    carried = ["doc_id"]
    for layer in _measures(F.col("text")):
        out = out.select(*(c for c in out.columns if c in {*carried, "text", "words", "lines", "sorted", "starts"} or c.startswith(("n_", "word_chars"))), *(x.alias(name) for name, x in layer))
    rules = _rules()
    bits = F.lit(0).cast("long")
    for k, name in enumerate(_rules_names()):
        bits = bits.bitwiseOR(F.when(rules[name], F.lit(1 << k)).otherwise(F.lit(0)).cast("long"))
    measured = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_letters", "n_upper"]
    return out.select("doc_id", *measured).withColumn("fail_bits", bits)


def apply_policy(entries: DataFrame, policy: Policy = STANDARD) -> DataFrame:
    """The ledger with policy, base_failed and kept."""
    failed = lambda p: F.col("fail_bits").bitwiseAND(F.lit(p.mask)) != 0
    return entries.withColumn("policy", F.lit(policy.version)).withColumn("base_failed", failed(BASE)).withColumn("kept", ~failed(BASE) & ~failed(policy))


def ablation(entries: DataFrame, policy: Policy = STANDARD) -> DataFrame:
    """For each rule of a policy: how many fail it, fail it alone, and how many stay if it is left out."""
    names = list(_rules_names())
    hit = F.col("fail_bits").bitwiseAND(F.lit(policy.mask))
    aggs = []
    for r in policy.rules:
        bit = 1 << names.index(r)
        aggs.append(F.struct(F.lit(r).alias("rule"), F.sum((hit.bitwiseAND(F.lit(bit)) != 0).cast("long")).alias("fails"), F.sum((hit == bit).cast("long")).alias("fails_alone"), F.sum((hit.bitwiseAND(F.lit(policy.mask & ~bit)) == 0).cast("long")).alias("kept_without")))
    return entries.agg(F.array(*aggs).alias("x")).select(F.inline("x"))


SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, list_filter(string_split_regex(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
  list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d),
g AS (SELECT doc_id, unnest(range(0, greatest(len(words) - 4, 0))) AS i, words FROM w),
v AS (SELECT doc_id, i, array_to_string(words[i + 1:i + 5], ' ') AS s FROM g),
r AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, s) AS n FROM v),
c AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat FROM r, (SELECT unnest(range(0, 5)) AS k) WHERE n > 1 GROUP BY doc_id),
m AS (SELECT w.doc_id, len(words)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
  (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
  (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(n_repeat, 0)::BIGINT AS n_repeat_words,
  len(lines)::BIGINT AS n_lines, (length(t) - length(regexp_replace(t, '\p{L}', '', 'g')))::BIGINT AS n_letters,
  (length(t) - length(regexp_replace(t, '\p{Lu}', '', 'g')))::BIGINT AS n_upper FROM w LEFT JOIN c USING (doc_id)),
b AS (SELECT *, (CASE WHEN n_words < 10 THEN 1 ELSE 0 END + CASE WHEN n_repeat_words * 100 > n_words * 20 THEN 2 ELSE 0 END
  + CASE WHEN n_words > 100000 THEN 4 ELSE 0 END + CASE WHEN n_words > 0 AND (word_chars < n_words * 2 OR word_chars > n_words * 15) THEN 8 ELSE 0 END
  + CASE WHEN n_symbols * 100 > 50 * n_words THEN 16 ELSE 0 END + CASE WHEN n_lines > 1 AND n_dup_lines * 100 > n_lines * 50 THEN 32 ELSE 0 END
  + CASE WHEN n_letters * 100 < word_chars * 50 THEN 64 ELSE 0 END + CASE WHEN n_upper * 100 > n_letters * 70 THEN 128 ELSE 0 END)::BIGINT AS fail_bits FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_letters, n_upper, fail_bits, 'standard-1' AS policy,
  (fail_bits & 3) <> 0 AS base_failed, (fail_bits & 251) = 0 AS kept FROM b
"""
