"""Windows of a corpus that may begin a form, by a bitset of the forms' first two tokens: what the join plan shuffles is little.

The bitset has 2^bits bits whatever the list's size, so its broadcast is bounded; a list too big for it only lets more windows pass.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orgspan.match.scan import greedy, tokenised


def _slot(first: Column, second: Column, bits: int) -> Column:
    return F.pmod(F.xxhash64(first, F.coalesce(second, F.lit(""))), F.lit(1 << bits)).cast("int")


def bitset(rows: DataFrame, bits: int = 22) -> np.ndarray:
    """One bit for the first two tokens of every form, and for the first token alone of a form of one; 2^bits / 8 bytes."""
    tokens = F.col("form_tokens")
    slots = rows.select(_slot(F.get(tokens, 0), F.get(tokens, 1), bits).alias("s")).distinct()
    words = slots.groupBy(F.shiftrightunsigned("s", 5).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, s % 32)")).alias("held"))
    out = np.zeros(max(1, (1 << bits) >> 5), np.uint32)
    for r in words.toLocalIterator():  # at most 2^bits / 32 rows
        out[r.word] = r.held
    return out


def longest(sentences: DataFrame, forms: DataFrame, form_col: str = "form", bits: int = 22) -> DataFrame:
    """scan.longest by windows that pass the bitset: those alone are sliced, joined by hash and compared, and resolved per sentence."""
    rows = tokenised(forms, form_col).persist()
    held = sentences.sparkSession.sparkContext.broadcast(bitset(rows, bits))
    lengths = sorted(r.len for r in rows.select("len").distinct().collect())  # lengths of names in tokens: few

    def passing(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        table = held.value
        for slots in batches:
            flat = slots.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
            hit = (table[flat >> 5] >> (flat & 31).astype(np.uint32)) & 1
            sizes = slots.value_lengths().to_numpy(zero_copy_only=False)
            ends = np.cumsum(sizes)
            at = np.flatnonzero(hit)
            row = np.searchsorted(ends, at, side="right")
            counts = np.bincount(row, minlength=len(sizes))
            offsets = np.r_[0, np.cumsum(counts)].astype(np.int32)
            yield pa.ListArray.from_arrays(pa.array(offsets), pa.array((at - (ends - sizes)[row]).astype(np.int32)))

    udf = F.arrow_udf(passing, "array<int>").asNondeterministic()
    tokens = F.col("tokens")
    long_rows, short_rows = [n for n in lengths if n > 1], 1 in lengths
    none = F.array().cast("array<int>")
    pairs = F.when(F.size(tokens) > 1, F.transform(F.sequence(F.lit(0), F.size(tokens) - 2), lambda i: _slot(F.get(tokens, i), F.get(tokens, i + 1), bits))).otherwise(none)
    single = F.transform(tokens, lambda t: _slot(t, F.lit(""), bits))
    asked = sentences.where(F.size(tokens) > 0).select("doc_id", "sent_no", "tokens", pairs.alias("pairs"), single.alias("single"))
    at = asked.select("doc_id", "sent_no", "tokens", udf("pairs").alias("two"), udf("single").alias("one"))
    many = F.flatten(F.transform("two", lambda i: F.transform(F.array(*map(F.lit, long_rows)).cast("array<int>"), lambda n: F.struct(i.alias("start"), n.alias("len")))))
    alone = F.transform("one", lambda i: F.struct(i.alias("start"), F.lit(1).alias("len"))) if short_rows else F.array().cast("array<struct<start: int, len: int>>")
    inside = F.filter(F.concat(many, alone), lambda w: w["start"] + w["len"] <= F.size(tokens))
    windows = at.select("doc_id", "sent_no", F.explode(F.transform(inside, lambda w: F.struct(w["start"].alias("start"), w["len"].alias("len"), F.slice(tokens, w["start"] + 1, w["len"]).alias("form_tokens")))).alias("w")).select("doc_id", "sent_no", "w.*")
    found = windows.withColumn("h", F.xxhash64("form_tokens")).join(rows.select("form_tokens", F.xxhash64("form_tokens").alias("h")), ["h", "form_tokens"], "left_semi")
    grouped = found.groupBy("doc_id", "sent_no").agg(F.collect_list(F.struct("start", "len")).alias("found"))  # one sentence's windows
    return grouped.select("doc_id", "sent_no", F.inline(greedy(F.col("found"))))
