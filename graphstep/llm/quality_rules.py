"""Quality rules kept as a ledger of failure bits.

Every rule is evaluated once per document.  The ledger stores one bit per rule
that failed and the measurements the rules used; a policy is a version name
with a mask of rules that reject.  Verdicts for any policy and ablations
(what would change without a rule) then come from bit operations on the ledger
alone, with no text read again.

Defined cases: a null or empty text has no words, so it fails ``few_words``;
a ratio over no words or lines counts as 0; repeated rows get equal ledgers;
an empty table gives an empty ledger.  Input columns of the same name as a
ledger column give way to it.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import text as tx

# The characters that count as symbols.
SYMBOLS = b"#*$%&|<>"

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper_words")


@dataclass(frozen=True)
class Rule:
    name: str
    bit: int
    fails: Column  # over MEASURES

    @property
    def mask(self) -> int:
        return 1 << self.bit


def default_rules() -> list[Rule]:
    c = F.col
    return [
        Rule("few_words", 0, c("n_words") < 50),
        Rule("repeats", 1, 100 * c("n_repeat_words") > 50 * c("n_words")),
        Rule("symbols", 2, 100 * c("n_symbols") > 40 * c("n_words")),
        Rule("shouting", 3, 100 * c("n_upper_words") > 60 * c("n_words")),
        Rule("dup_lines", 4, (c("n_dup_lines") >= 3) & (100 * c("n_dup_lines") > 40 * c("n_lines"))),
        Rule("word_length", 5, (c("word_chars") < 2 * c("n_words")) | (c("word_chars") > 20 * c("n_words"))),
    ]


BASE = ("few_words", "repeats")
#: Versions of the policy: names of the rules that reject a document.
POLICIES = {
    "v1": BASE,
    "v2": (*BASE, "symbols", "shouting"),
    "v3": (*BASE, "symbols", "shouting", "dup_lines", "word_length"),
}
CURRENT = "v3"

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(SYMBOLS)] = True


def _measure(p: tx.Piece) -> dict[str, np.ndarray]:
    n, data = p.rows, p.data
    words = p.counts()

    def per_doc(marks: np.ndarray) -> np.ndarray:
        total = np.zeros(len(data) + 1, np.int64)
        np.cumsum(marks, out=total[1:])
        return total[p.offsets[1:]] - total[p.offsets[:-1]]

    code_points = per_doc(((data & 0xC0) != 0x80) & ~tx.IS_SPACE[data])
    out = {"n_words": words, "word_chars": code_points, "n_symbols": per_doc(_SYMBOL[data])}

    # Lines with a word, compared by their whole text.
    feeds = np.flatnonzero(data == 10)
    starts = np.unique(np.concatenate([p.offsets[:-1], feeds + 1]))
    starts = starts[starts < len(data)]
    if len(starts):
        ends = np.append(starts[1:], len(data))
        ends = ends - ((data[ends - 1] == 10) & (ends > starts)).astype(np.int64)
        worded = np.searchsorted(p.start, ends) > np.searchsorted(p.start, starts)
        starts, ends = starts[worded], ends[worded]
        of = np.searchsorted(p.offsets[1:], starts, side="right")
        hashes = tx.span_hashes(data, starts, ends) if len(starts) else np.zeros(0, np.uint64)
        key = tx.mix(hashes + tx.mix(of.astype(np.uint64)))
        _, first = np.unique(key, return_index=True)
        lines = np.bincount(of, minlength=n)
        out |= {"n_lines": lines, "n_dup_lines": lines - np.bincount(of[first], minlength=n)}
    else:
        out |= {"n_lines": np.zeros(n, np.int64), "n_dup_lines": np.zeros(n, np.int64)}

    # Words in three-word runs that occur twice or more in their text.
    h = p.word_hashes()
    runs = tx.run_hashes(h, 3)
    repeated = np.zeros(len(h), bool)
    if len(runs):
        inside = np.flatnonzero(p.doc[: len(runs)] == p.doc[2:])
        key = tx.mix(runs[inside] + tx.mix(p.doc[inside].astype(np.uint64)))
        order = np.argsort(key)
        same = key[order][1:] == key[order][:-1]
        twice = np.zeros(len(key), bool)
        twice[1:] |= same
        twice[:-1] |= same
        hits = inside[order[twice]]
        for k in range(3):
            repeated[hits + k] = True
    out["n_repeat_words"] = np.bincount(p.doc[repeated], minlength=n)

    # Words in capitals: an ASCII capital and no ASCII small letter.
    def within(marks: np.ndarray) -> np.ndarray:
        total = np.zeros(len(data) + 1, np.int64)
        np.cumsum(marks, out=total[1:])
        return total[p.end] - total[p.start]

    capitals, small = within((data >= 65) & (data <= 90)), within((data >= 97) & (data <= 122))
    out["n_upper_words"] = np.bincount(p.doc[(capitals >= 1) & (small == 0)], minlength=n)
    return out


def measured(docs: DataFrame, text: str = "text") -> DataFrame:
    """All columns and the measurements of each document, in one pass over the texts."""
    kept = [f for f in docs.schema.fields if f.name not in MEASURES]
    schema = T.StructType([*kept, *(T.StructField(m, T.LongType()) for m in MEASURES)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = [_measure(p) for p in tx.pieces(batch.column(text))]
            columns = {m: pa.array(np.concatenate([x[m] for x in parts]) if parts else [], pa.int64()) for m in MEASURES}
            yield tx.with_columns(batch, **columns)

    return docs.select(*(f.name for f in kept)).mapInArrow(run, schema)


def ledger(docs: DataFrame, text: str = "text", rules: list[Rule] | None = None) -> DataFrame:
    """All columns, the measurements and ``failed_bits``, with a bit for each rule that failed."""
    rules = rules or default_rules()
    bits = F.lit(0).cast("long")
    for rule in rules:
        bits = bits.bitwiseOR(F.when(rule.fails, F.lit(rule.mask)).otherwise(F.lit(0)).cast("long"))
    return measured(docs, text).withColumn("failed_bits", bits)


def mask_of(names: tuple[str, ...], rules: list[Rule] | None = None) -> int:
    by_name = {r.name: r.mask for r in rules or default_rules()}
    return sum(by_name[n] for n in names)


def passes(version: str = CURRENT, bits: str = "failed_bits") -> Column:
    """Whether a ledger row passes a version of the policy."""
    return F.col(bits).bitwiseAND(F.lit(mask_of(POLICIES[version])).cast("long")) == 0


def apply_policies(book: DataFrame, versions: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """The ledger with a ``kept_<version>`` column for each policy."""
    versions = versions or POLICIES
    none = lambda names: F.col("failed_bits").bitwiseAND(F.lit(mask_of(names)).cast("long")) == 0
    return book.withColumns({f"kept_{v}": none(names) for v, names in versions.items()})


def ablations(book: DataFrame, version: str = CURRENT, rules: list[Rule] | None = None) -> DataFrame:
    """Per rule of a policy: documents it fails, and those that only it rejects.

    One bitwise aggregation: rows shrink to distinct failure words first, so
    what is shuffled does not grow with the documents.
    """
    rules = [r for r in rules or default_rules() if r.name in POLICIES[version]]
    mask = mask_of(POLICIES[version])
    words = book.groupBy(F.col("failed_bits").bitwiseAND(F.lit(mask).cast("long")).alias("w")).agg(F.count("*").alias("n"))
    has = lambda r: F.col("w").bitwiseAND(F.lit(r.mask).cast("long")) != 0
    zero = lambda c: F.coalesce(F.sum(F.when(c, F.col("n"))), F.lit(0).cast("long"))
    columns = []
    for r in rules:
        columns.append(F.struct(F.lit(r.name).alias("rule"), zero(has(r)).alias("n_failed"), zero(F.col("w") == r.mask).alias("n_only")))
    return words.agg(F.array(*columns).alias("rows")).selectExpr("inline(rows)")
