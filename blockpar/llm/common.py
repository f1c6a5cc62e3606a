"""What the operators of this folder share: the shared folder, written tables, words as numbers."""

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockpar.sources.io import drop_written, shared_folder, written  # noqa: F401

#: Texts are tokenised in slices of about so many bytes, so that one batch of very long texts needs little memory.
SLICE_BYTES = 4 << 20
#: A side is broadcast only if it has at most so many rows of a few numbers each.
BROADCAST_ROWS = 2_000_000


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def few(df: DataFrame, rows: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint where the counted rows are within the limit; beyond it the join shuffles."""
    return F.broadcast(df) if rows <= limit else df


def slices(texts: pa.Array, most: int = SLICE_BYTES):
    """(first row, texts) slices of about `most` bytes, of one row at least."""
    n = len(texts)
    if not n:
        return
    sizes = np.asarray(pc.fill_null(pc.binary_length(texts), 0), dtype=np.int64)
    block = np.cumsum(sizes) // most
    cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), n]
    for a, b in zip(cuts, cuts[1:]):
        yield a, texts.slice(a, b - a)


def words_of(texts: pa.Array, letters_only: bool = True) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(distinct lower-case words, the number of each word of each text in turn, words of each text). Null is like empty.

    letters_only: words are runs of letters and digits, else runs without white space.
    """
    low = pc.utf8_lower(pc.fill_null(texts.cast(pa.large_string()), ""))
    if letters_only:
        low = pc.replace_substring_regex(low, r"[^\p{L}\p{N}]+", " ")
        parts = pc.split_pattern(low, " ")
    else:
        parts = pc.utf8_split_whitespace(low)
    if isinstance(parts, pa.ChunkedArray):
        parts = parts.combine_chunks()
    flat = parts.flatten().dictionary_encode()
    lens = np.asarray(pc.list_value_length(parts), dtype=np.int64)
    codes = np.asarray(flat.indices, dtype=np.int32)
    empty = pc.index(flat.dictionary, pa.scalar("", flat.dictionary.type)).as_py()
    if empty >= 0:
        full = codes != empty
        ends = np.concatenate([[0], np.cumsum(full)])
        at = np.concatenate([[0], np.cumsum(lens)])
        lens = ends[at[1:]] - ends[at[:-1]]
        codes = codes[full]
    return flat.dictionary, codes, lens


def hashes(words: pa.Array) -> np.ndarray:
    """A 64-bit number for each word, the same on every machine."""
    from pandas.util import hash_array

    return hash_array(words.to_numpy(zero_copy_only=False), categorize=False)


def mixed(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """Each 64-bit number spread over all 64 bits (the finaliser of splitmix64)."""
    x = x.astype(np.uint64, copy=True)
    x += np.uint64((salt * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) & 0xFFFFFFFFFFFFFFFF)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def owners(lens: np.ndarray) -> np.ndarray:
    """The number of its text for each word."""
    return np.repeat(np.arange(len(lens)), lens)


def sums(values: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """Sums of consecutive runs; works for empty runs too. values: one row for each word."""
    total = np.concatenate([np.zeros((1, *values.shape[1:])), np.cumsum(values, axis=0, dtype=np.float64)])
    ends = np.cumsum(lens)
    return total[ends] - total[ends - lens]
