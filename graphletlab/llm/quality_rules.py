"""Quality rules on documents, and on their hosts.

Rules on a document read its words and lines. A host is judged rule by rule, by how often its documents fail it: failures
are counted by host, and each rate is shrunk towards the mean of all hosts by a beta prior whose two parameters
are fitted to all hosts by moments, so that a host with few documents isn't condemned by one of them. A host is rejected, and its
documents with it, if for any rule its shrunk rate reaches the rule's limit: SPREADS standard deviations of the prior above the
prior's mean, so that it stands out among hosts, but no less than HOST_LIMITS' first value, so that a host
most of whose documents pass stays, and no more than the second, so that hosts that nearly always fail go however many there are.

Words are runs of other than ASCII white space. Null and empty texts have no words and fail. A null host is one host
of its own. Repeated rows count as often as they occur. Counts are long; extra columns pass through unless a result has their name.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.llm.batches import append_columns, as_bytes

#: Fixed values of the rules.
LEAST_WORDS, MOST_REPEATED_PERCENT = 50, 50
SYMBOLS = b"#*$%&|<>"
#: The least and the largest limit of a shrunk rate, and the standard deviations of the prior that lie between its mean and the limit.
HOST_LIMITS, SPREADS = (0.5, 0.8), 3.0
COUNTS = {"n_words": "bigint", "word_chars": "bigint", "n_symbols": "bigint", "n_dup_lines": "bigint", "n_repeat_words": "bigint"}
_CONTINUATION = bytes(range(0x80, 0xC0))


def repeated_words(words: list[bytes]) -> int:
    """Words that lie in a window of three that the text holds twice or more."""
    n = len(words)
    if n < 4:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter([number.setdefault(w, len(number)) for w in words], np.int64, n)
    m = len(number)
    if m < 1 << 20:
        windows = (ids[:-2] * m + ids[1:-1]) * m + ids[2:]
    else:  # three such numbers don't fit into 64 bits: number the pairs first
        pairs = np.unique(ids[:-1] * m + ids[1:], return_inverse=True)[1]
        windows = pairs[:-1] * m + ids[2:]
    order = np.sort(windows)
    twice = order[1:][order[1:] == order[:-1]]
    if not len(twice):
        return 0
    hit = np.isin(windows, twice)
    covered = np.zeros(n, bool)
    for k in range(3):
        covered[k : n - 2 + k] |= hit
    return int(covered.sum())


def counts_of(data: bytes) -> tuple[int, int, int, int, int]:
    words = data.split()
    lines = [x for x in data.split(b"\n") if x.strip()]
    return (len(words), len(b"".join(words).translate(None, _CONTINUATION)), len(data) - len(data.translate(None, SYMBOLS)), len(lines) - len(set(lines)), repeated_words(words))


def document_counts(df: DataFrame, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Adds the five counts."""

    def make():
        def work(column: pa.Array) -> list[pa.Array]:
            return [pa.array(c, pa.int64()) for c in zip(*map(counts_of, as_bytes(column)))]

        return work

    return append_columns(df, make, [text], COUNTS, keep)


def rules() -> dict:
    """The rules on a document, over its counts: true if it fails."""
    return {"few_words": F.col("n_words") < LEAST_WORDS, "repeats": 100 * F.col("n_repeat_words") > MOST_REPEATED_PERCENT * F.col("n_words")}


def base_failed():
    return reduce(or_, rules().values())


def with_rules(counted: DataFrame) -> DataFrame:
    """Adds a column for each rule, and base_failed."""
    return counted.withColumns(rules() | {"base_failed": base_failed()})


def host_verdicts(judged: DataFrame, host: str = "source", failed: tuple[str, ...] = ("few_words", "repeats"), limits: tuple[float, float] = HOST_LIMITS, spreads: float = SPREADS, weight: str | None = None) -> DataFrame:
    """A row a host: host, n, for each rule failed_<rule> and rate_<rule> (shrunk), and host_kept. Each rule's prior comes from all hosts' rates by moments.

    weight: a column with the documents that a row of judged stands for, one each if None. judged is read twice: give it from a table.
    """
    each = F.col(weight) if weight else F.lit(1).cast("long")
    hosts = judged.groupBy(F.col(host).alias("host")).agg(F.sum(each).alias("n"), *[F.sum(F.when(F.col(r), each).otherwise(0)).alias(f"failed_{r}") for r in failed])
    rate = lambda r: F.col(f"failed_{r}") / F.col("n")
    m = hosts.agg(F.avg(1 / F.col("n")).alias("inv_n"), *[f(rate(r)).alias(f"{name}_{r}") for r in failed for name, f in (("mean", F.avg), ("var", F.var_samp))]).first()  # one row
    rates, kept = {}, F.lit(True)
    for r in failed:
        mean = min(max(m[f"mean_{r}"] if m[f"mean_{r}"] is not None else 0.5, 1e-6), 1 - 1e-6)
        spread = mean * (1 - mean)
        between = max((m[f"var_{r}"] or 0.0) - spread * (m["inv_n"] or 0.0), spread * 1e-4)  # without what chance adds
        strength = max(spread / between - 1, 1e-3)
        limit = min(max(limits[0], mean + spreads * (spread / (strength + 1)) ** 0.5), limits[1])
        rates[f"rate_{r}"] = (F.col(f"failed_{r}") + F.lit(mean * strength)) / (F.col("n") + F.lit(strength))
        kept = kept & (F.col(f"rate_{r}") < limit)
    return hosts.withColumns(rates).withColumn("host_kept", kept)


def join_verdicts(judged: DataFrame, verdicts: DataFrame, host: str = "source") -> DataFrame:
    """Adds kept. Only rejected hosts are joined, and null-safe, so a host with a third of all documents isn't a hot key unless rejected."""
    rejected = verdicts.where(~F.col("host_kept")).select(F.col("host").alias("__host"), F.lit(True).alias("__rejected"))
    joined = judged.join(rejected, F.col(host).eqNullSafe(F.col("__host")), "left")
    return joined.withColumn("kept", ~F.col("base_failed") & F.col("__rejected").isNull()).drop("__host", "__rejected")
