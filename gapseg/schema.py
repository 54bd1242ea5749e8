"""Column contracts: what each public function needs, checked by name."""

from __future__ import annotations

from pyspark.sql import DataFrame

KEYS = ("lang", "doc_id", "sent_id")
SENTENCE = (*KEYS, "chars", "tags", "starts")
GAP = (*KEYS, "gap", "l2", "l1", "r0", "r1", "r2", "tag", "word", "n_chars")
LIMITS = ("strong_lo", "strong_hi", "weak_lo", "weak_hi", "final_cut")


def require(df: DataFrame, *columns: str) -> DataFrame:
    """``df`` itself, or an error that names the first missing column."""
    for c in columns:
        if c not in df.columns:
            raise ValueError(f"missing column: {c}")
    return df
