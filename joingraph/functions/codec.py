"""Variable-length integers (7 payload bits a byte) and column blocks, as measuring tools."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, LongType


def varint_size(x: Column | str) -> Column:
    """Bytes of the unsigned value: one for each started 7 bits, one at least; ten for negatives."""
    x = F.col(x) if isinstance(x, str) else x
    return F.when(x < 0, F.lit(10)).otherwise(F.aggregate(F.sequence(F.lit(1), F.lit(8)), F.lit(1), lambda n, k: n + F.when(F.call_function("shiftright", x, (k * 7).cast("int")) > 0, F.lit(1)).otherwise(F.lit(0))))


def varint_size_sql(x: str) -> str:
    return "(1 + " + " + ".join(f"CASE WHEN {x} >= {1 << (7 * k)} THEN 1 ELSE 0 END" for k in range(1, 9)) + ")"


def sizes(values: np.ndarray) -> np.ndarray:
    v = values.astype(np.uint64)
    size = np.ones(len(v), np.int64)
    for k in range(1, 10):
        size += v >> np.uint64(7 * k) > 0
    return size


def encode(values: np.ndarray) -> bytes:
    """The values one after the other; all of a length are written at once."""
    v, size = values.astype(np.uint64), sizes(values)
    out = np.zeros(int(size.sum()), np.uint8)
    start = np.cumsum(size) - size
    for k in range(int(size.max(initial=0))):
        has = size > k
        out[start[has] + k] = ((v[has] >> np.uint64(7 * k)) & np.uint64(127)).astype(np.uint8) | ((size[has] > k + 1).astype(np.uint8) << 7)
    return out.tobytes()


def decode(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    if not len(raw):
        return np.zeros(0, np.uint64)
    last = np.flatnonzero(raw < 128)
    start = np.append(0, last[:-1] + 1)
    place = np.arange(len(raw)) - np.repeat(start, last - start + 1)
    return np.add.reduceat((raw & 127).astype(np.uint64) << (7 * place).astype(np.uint64), start)


@F.pandas_udf(BinaryType())
def varint_encode(x: pd.Series) -> pd.Series:
    values = x.to_numpy(np.int64)
    data, upto = encode(values), np.cumsum(sizes(values)).tolist()
    return pd.Series([data[a:b] for a, b in zip([0, *upto[:-1]], upto, strict=True)])


@F.pandas_udf(LongType())
def varint_decode(x: pd.Series) -> pd.Series:
    return pd.Series(decode(b"".join(x)).astype(np.int64))


def lzf(data: bytes) -> bytes:
    """LZF blocks: runs of up to 32 literals, and references of 3 to 264 bytes up to 8192 back."""
    out, seen, n, at, start = bytearray(), {}, len(data), 0, 0

    def literals(upto: int) -> None:
        for k in range(start, upto, 32):
            part = data[k : min(k + 32, upto)]
            out.append(len(part) - 1)
            out.extend(part)

    while at + 2 < n:
        key = data[at : at + 3]
        back = at - seen.get(key, at)
        seen[key] = at
        if not 0 < back <= 8192:
            at += 1
            continue
        size = 3
        while size < 264 and at + size < n and data[at + size] == data[at - back + size]:
            size += 1
        literals(at)
        far = back - 1
        if size < 9:
            out.append((size - 2) << 5 | far >> 8)
        else:
            out += bytes((7 << 5 | far >> 8, size - 9))
        out.append(far & 255)
        at += size
        start = at
    literals(n)
    return bytes(out)


def unlzf(data: bytes) -> bytes:
    out, at = bytearray(), 0
    while at < len(data):
        head = data[at]
        at += 1
        if head < 32:
            out += data[at : at + head + 1]
            at += head + 1
            continue
        size = head >> 5
        if size == 7:
            size += data[at]
            at += 1
        back = ((head & 31) << 8) + data[at] + 1
        at += 1
        for _ in range(size + 2):
            out.append(out[-back])
    return bytes(out)


def block_sizes(df: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """(key, n, raw, row_bytes, column_bytes, varint_bytes) of the rows that go to each site: LZF bytes
    row by row, and as column blocks, and the first column as variable-length integers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column(key).to_numpy(zero_copy_only=False)
            data = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype("<f8" if pa.types.is_floating(batch.column(c).type) else "<i8").view("<i8") for c in columns], 1)
            rows = []
            for k in np.unique(keys):
                part = data[keys == k]
                rows.append((int(k), len(part), part.nbytes, len(lzf(part.tobytes())), sum(len(lzf(np.ascontiguousarray(part[:, j]).tobytes())) for j in range(part.shape[1])), len(encode(part[:, 0]))))
            names = [key, "n", "raw", "row_bytes", "column_bytes", "varint_bytes"]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)] if rows else [pa.array([], pa.int64())] * 6, names)

    sized = df.select(F.col(key).cast("long").alias(key), *columns).repartition(key).sortWithinPartitions(key, columns[0]).mapInArrow(run, f"{key} long, n long, raw long, row_bytes long, column_bytes long, varint_bytes long")
    return sized.groupBy(key).agg(*[F.sum(c).alias(c) for c in ("n", "raw", "row_bytes", "column_bytes", "varint_bytes")])
