"""Rule bitmask ledger.

Each text is measured once, each rule is evaluated once on the measures, and
the ledger keeps the measures and one bit for each failed rule.  Policies are
versioned sets of rules; a verdict is a bitwise test, and ablations are sums
over the distinct masks, so that trying another policy reads no text.

Null or empty text: no words, so the rule on short texts fails.  Repeated rows
are judged one by one; ties do not occur; an empty table gives an empty ledger.
Columns of the input ride along untouched; a ledger column replaces an input
column of the same name.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.llm import textkernel as tk
from partialsky.llm.support import table

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_distinct_words")
_SYMBOL = np.zeros(256, dtype=bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True


def measure_slice(s: tk.Slice) -> np.ndarray:
    """The measures of each text of a slice, a row for each measure."""
    data, off = s.data, s.offsets
    starts, ends, text = s.words()
    hashes = s.hashes(starts, ends)
    inside = ~_SPACE[data]
    out = [np.bincount(text, minlength=s.n), s.per_text(inside & ((data & 0xC0) != 0x80)), s.per_text(_SYMBOL[data])]

    breaks = np.flatnonzero(data == 10)
    line_start = np.concatenate((off[:-1], breaks + 1))
    line_text = np.concatenate((np.arange(s.n), np.searchsorted(off, breaks, side="right") - 1))
    order = np.lexsort((line_start, line_text))
    line_start, line_text = line_start[order], line_text[order]
    line_end = off[1:][line_text].copy()
    same = line_text[1:] == line_text[:-1]
    line_end[:-1][same] = line_start[1:][same] - 1
    filled = np.concatenate(([0], np.cumsum(inside)))
    worded = filled[line_end] > filled[line_start]
    line_start, line_end, line_text = line_start[worded], line_end[worded], line_text[worded]
    n_lines = np.bincount(line_text, minlength=s.n)
    first = tk.distinct(tk.keyed(s.hashes(line_start, line_end), line_text))
    out.append(n_lines - np.bincount(line_text[first], minlength=s.n))

    run, at = tk.windows(hashes, text, 3)
    at = at[tk.repeated(tk.keyed(run, text[at]))]
    covered = np.zeros(len(hashes) + 2, dtype=bool)
    for k in range(3):
        covered[at + k] = True
    out.append(np.bincount(text[covered[: len(hashes)]], minlength=s.n))

    out += [n_lines, s.per_text((data >= 65) & (data <= 90))]
    out.append(np.bincount(text[tk.distinct(tk.keyed(hashes, text))], minlength=s.n))
    return np.stack(out).astype(np.int64)


def measured(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for texts in batches:
        parts = [measure_slice(s) for s in tk.slices(texts)]
        values = np.concatenate(parts, axis=1) if parts else np.zeros((len(MEASURES), 0), np.int64)
        del texts
        yield pa.StructArray.from_arrays([pa.array(v) for v in values], names=list(MEASURES))


def measures(text: Column) -> Column:
    """A struct of the measures of a text column."""

    # the annotations tell Spark that this maps an iterator of batches
    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        yield from measured(batches)
        tk.released()

    return F.arrow_udf(over, ", ".join(f"{m}: long" for m in MEASURES).join(("struct<", ">")))(text)


@dataclass(frozen=True)
class Rule:
    """A rule fails where its condition, SQL over the measures, is true."""

    bit: int
    name: str
    fails: str


RULES = (
    Rule(0, "few_words", "n_words < 50"),
    Rule(1, "repeated_windows", "100 * n_repeat_words > 50 * n_words"),
    Rule(2, "symbols", "10 * n_symbols > n_words"),
    Rule(3, "repeated_lines", "n_lines >= 4 AND 2 * n_dup_lines > n_lines"),
    Rule(4, "capitals", "3 * n_upper > word_chars"),
    Rule(5, "long_words", "word_chars > 30 * n_words"),
    Rule(6, "few_distinct_words", "n_words >= 50 AND 10 * n_distinct_words < n_words"),
)
BASE = 0b0000011
#: Versions of the policy: the rules whose failure rejects a text.
POLICIES = {"base-1": BASE, "strict-1": 0b1111111, "production-1": 0b1011111}


def ledger(df: DataFrame, text: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows with their measures and ``failed_bits``; one pass over the texts, no shuffle."""
    known = df.withColumn("_measures", measures(F.col(text)))
    known = known.withColumns({m: F.col(f"_measures.{m}") for m in MEASURES}).drop("_measures")
    bits = F.lit(0).cast("long")
    for r in rules:
        bits = bits.bitwiseOR(F.when(F.expr(r.fails), F.lit(1 << r.bit)).otherwise(F.lit(0)).cast("long"))
    return known.withColumn("failed_bits", bits)


def verdict(bits: Column, policy: str) -> Column:
    """True where no rule of the policy failed."""
    return bits.bitwiseAND(F.lit(POLICIES[policy]).cast("long")) == 0


def passing(df: DataFrame, policy: str = "production-1", text: str = "text") -> DataFrame:
    """The rows that pass a policy and the base rules, with the columns they came with, whatever their names."""
    held = ledger(df.select(F.struct("*").alias("_row")), f"_row.{text}")
    return held.where(verdict(F.col("failed_bits"), "base-1") & verdict(F.col("failed_bits"), policy)).select("_row.*")


def ablation(held: DataFrame, policy: str = "production-1", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """For each rule: texts it fails, texts only it fails within the policy, texts kept if the policy lacked or had it.

    The texts are first counted by mask, which leaves at most 2**rules rows.
    """
    mask = POLICIES[policy]
    by_mask = held.groupBy("failed_bits").agg(F.count(F.lit(1)).alias("n"))
    spark = held.sparkSession
    names = spark.createDataFrame([(r.bit, r.name, 1 << r.bit, mask & ~(1 << r.bit), mask | (1 << r.bit)) for r in rules], "bit int, rule string, own long, without long, having long")
    n = F.col("n")
    hit = lambda m: F.col("failed_bits").bitwiseAND(F.col(m))
    total = lambda c: F.sum(F.when(c, n).otherwise(F.lit(0)))
    return (
        by_mask.join(F.broadcast(names), F.lit(True), "cross")
        .groupBy("bit", "rule")
        .agg(total(hit("own") != 0).alias("failed"), total((hit("own") != 0) & (hit("without") == 0)).alias("failed_alone"), total(hit("without") == 0).alias("kept_without"), total(hit("having") == 0).alias("kept_with"))
    )


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = ledger(table(spark, sf_dir, "documents").select("doc_id", "text"))
    base_failed = ~verdict(F.col("failed_bits"), "base-1")
    return held.select("doc_id", *MEASURES[:5], base_failed.alias("base_failed"), (~base_failed & verdict(F.col("failed_bits"), "production-1")).alias("kept"), "failed_bits")


#: The measures by plain SQL, word by word.
SQL = r"""
WITH w AS (
  SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents
), tri AS (
  SELECT doc_id, i, list_value(words[i], words[i + 1], words[i + 2]) AS win FROM w, unnest(range(1, greatest(len(words) - 1, 1))) AS t(i)
), rep AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, win) AS n FROM tri) WHERE n > 1
), cov AS (
  SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM rep, unnest([0, 1, 2]) AS u(k) GROUP BY doc_id
), lines AS (
  SELECT doc_id, line FROM w, unnest(string_split(text, chr(10))) AS t(line) WHERE regexp_matches(line, '[^\x20\x09-\x0D]')
), dup AS (
  SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines, count(*) AS n_lines FROM lines GROUP BY doc_id
), m AS (
  SELECT doc_id, len(words)::BIGINT AS n_words, length(array_to_string(words, ''))::BIGINT AS word_chars,
    length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
    coalesce(n_dup_lines, 0)::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words,
    coalesce(n_lines, 0) AS n_lines, length(regexp_replace(text, '[^A-Z]', '', 'g')) AS n_upper, len(list_distinct(words)) AS n_distinct_words
  FROM w LEFT JOIN dup USING (doc_id) LEFT JOIN cov USING (doc_id)
), b AS (
  SELECT *, ((n_words < 50)::INT + 2 * (100 * n_repeat_words > 50 * n_words)::INT + 4 * (10 * n_symbols > n_words)::INT
    + 8 * (n_lines >= 4 AND 2 * n_dup_lines > n_lines)::INT + 16 * (3 * n_upper > word_chars)::INT + 32 * (word_chars > 30 * n_words)::INT
    + 64 * (n_words >= 50 AND 10 * n_distinct_words < n_words)::INT)::BIGINT AS failed_bits FROM m
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (failed_bits & 3) <> 0 AS base_failed,
  (failed_bits & 95) = 0 AS kept, failed_bits
FROM b
"""
