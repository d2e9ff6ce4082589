"""Quality rules as a bitmask ledger.

Every rule is evaluated once for each document.  The ledger keeps the
measurements and one bit for each rule that the document fails; a policy is a
versioned mask of rules, and policies, ablations and rule overlaps are computed
from the bits alone, never from the texts again.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import whole_text, without

# Characters that count as symbols.
SYMBOLS = b"#*$%&|<>"
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_text_lines")

#: Rule name to failing condition in terms of the measures; the place in the list is the bit.
RULES = [
    ("few_words", "n_words < 50"),
    ("repeated_words", "100 * n_repeat_words > 50 * n_words"),
    ("symbols", "10 * n_symbols > n_words"),
    ("short_words", "word_chars < 3 * n_words - n_words div 2"),
    ("long_words", "word_chars > 12 * n_words"),
    ("repeated_lines", "10 * n_dup_lines > 3 * n_text_lines"),
]
BITS = {name: 1 << k for k, (name, _) in enumerate(RULES)}


@dataclass(frozen=True)
class Policy:
    """A version of what rejects a document."""

    version: str
    rules: tuple[str, ...]

    @property
    def mask(self) -> int:
        return sum(BITS[r] for r in self.rules)


BASE = Policy("base", ("few_words", "repeated_words"))
POLICIES = [
    BASE,
    Policy("2024-01", ("few_words", "repeated_words", "symbols")),
    Policy("2024-02", tuple(BITS)),
]
CURRENT = POLICIES[-1]


def measure(raw: bytes) -> tuple[int, ...]:
    """MEASURES of a UTF-8 text."""
    words = raw.split()
    n = len(words)
    chars = len(b"".join(words).decode("utf-8", "replace"))
    symbols = len(raw) - len(raw.translate(None, SYMBOLS))
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
    repeated = 0
    if n > 3:
        number: dict[bytes, int] = {}
        ids = np.fromiter((number.setdefault(w, len(number)) for w in words), np.int64, n)
        if len(number) < n:
            v = len(number)
            two = ids[:-2] * v + ids[1:-1]
            if v > 2_000_000:  # else three ids fit in 63 bits
                two = np.unique(two, return_inverse=True)[1]
            order = np.argsort(three := two * v + ids[2:], kind="stable")
            same = three[order[1:]] == three[order[:-1]]
            if same.any():
                hit = np.zeros(n + 1, np.int64)
                again = np.unique(np.concatenate([order[1:][same], order[:-1][same]]))
                np.add.at(hit, again, 1)
                np.add.at(hit, again + 3, -1)
                repeated = int((np.cumsum(hit)[:n] > 0).sum())
    return n, chars, symbols, len(lines) - len(set(lines)), repeated, len(lines)


def measures(text: Column) -> Column:
    """struct of MEASURES."""

    @F.arrow_udf(", ".join(f"{m} bigint" for m in MEASURES))
    def run(texts: pa.Array) -> pa.Array:
        found = [measure(x or b"") for x in texts.cast(pa.binary()).to_pylist()]
        table = np.array(found, np.int64).reshape(-1, len(MEASURES))
        return pa.StructArray.from_arrays([pa.array(table[:, k]) for k in range(len(MEASURES))], list(MEASURES))

    return run(text)


def ledger(docs: DataFrame, *, text_col: str = "text") -> DataFrame:
    """docs with a column for each measure, and fail_bits.

    One pass, no shuffle.  Cases: a null or empty text has zero of everything
    and fails the rule on few words only.  Repeated rows are judged alike, very
    long texts whole, one at a time; an empty table gives an empty ledger.  Columns of the input with the names of
    measures or fail_bits give way; all others pass through.
    """
    docs = without(docs, *MEASURES, "fail_bits")
    rows = docs.withColumn("__m", measures(whole_text(text_col))).select(*docs.columns, "__m.*")
    bits = None
    for name, failing in RULES:
        bit = F.when(F.expr(failing), F.lit(BITS[name])).otherwise(F.lit(0)).cast("bigint")
        bits = bit if bits is None else bits.bitwiseOR(bit)
    return rows.withColumn("fail_bits", bits)


def fails(policy: Policy) -> Column:
    return F.col("fail_bits").bitwiseAND(F.lit(policy.mask)) != 0


def keep(docs: DataFrame, *, text_col: str = "text", policy: Policy = CURRENT) -> DataFrame:
    """The rows of docs that no rule of the policy rejects, with docs' columns; decided by the ledger's bits."""
    rows = docs.select(F.struct("*").alias("__row"), F.col(text_col).alias("__text"))
    return ledger(rows, text_col="__text").where(~fails(policy)).select("__row.*")


def ablations(found: DataFrame, policies: list[Policy] = POLICIES) -> DataFrame:
    """(version, rule, n_docs, n_rejected, n_failing, n_only): what each rule of each policy does.

    n_only is how many more documents would stay without the rule.  The ledger
    shrinks to its distinct bit patterns first, at most two to the number of
    rules, so policies by rules cost nothing more.
    """
    patterns = found.groupBy("fail_bits").agg(F.count("*").alias("n"))
    wanted = [
        F.struct(F.lit(p.version).alias("version"), F.lit(r).alias("rule"), F.lit(p.mask).alias("mask"), F.lit(BITS[r]).alias("bit"))
        for p in policies
        for r in p.rules
    ]
    both = patterns.select("fail_bits", "n", F.inline(F.array(*wanted)))
    failed = F.col("fail_bits").bitwiseAND(F.col("mask"))
    total = lambda cond: F.sum(F.when(cond, F.col("n")).otherwise(F.lit(0)))
    return both.groupBy("version", "rule").agg(
        F.sum("n").alias("n_docs"),
        total(failed != 0).alias("n_rejected"),
        total(F.col("fail_bits").bitwiseAND(F.col("bit")) != 0).alias("n_failing"),
        total(failed == F.col("bit")).alias("n_only"),
    )
