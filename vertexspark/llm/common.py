"""What the operators of this subpackage share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: The white space of the words used here: space and U+0009 to U+000D.
WHITE = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
GAP = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def trimmed(text: Column) -> Column:
    """The text without white space at its ends; null becomes empty."""
    return F.btrim(F.coalesce(text, F.lit("")), F.lit(WHITE))


def words(text: Column) -> Column:
    """Array of the words of a text; empty for null, empty and blank texts."""
    bare = trimmed(text)
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, GAP))


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def bucket(key: Column, modulus: int) -> Column:
    """crc32 of the key's text modulo ``modulus``; a null key counts as an empty text."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % modulus


def fresh(df: DataFrame, stem: str) -> str:
    """A column name that ``df`` does not have."""
    have = {c.lower() for c in df.columns}
    name = f"_{stem}"
    while name in have:
        name += "_"
    return name


def slices(values: list, size: int = 1 << 20) -> Iterator[list]:
    """Runs of values of about ``size`` characters, so that what is made of them stays small."""
    run, n = [], 0
    for v in values:
        run.append(v)
        n += len(v) if isinstance(v, str) else 1000
        if n >= size:
            yield run
            run, n = [], 0
    if run:
        yield run


def runs(texts, size: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """First row and number of rows of runs of about ``size`` bytes of an Arrow array of texts."""
    import pyarrow.compute as pc

    n = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(np.where(n > 0, n, 1000))
    at = 0
    while at < len(ends):
        stop = min(len(ends), int(np.searchsorted(ends, (ends[at - 1] if at else 0) + size)) + 1)
        yield at, stop - at
        at = stop


def numbered_words(texts, split: str) -> tuple[np.ndarray, np.ndarray, object]:
    """The words of an Arrow array of texts as numbers in one row, words of each text, and the distinct words by number.

    ``split`` is the Arrow function that cuts at white space: "ascii_split_whitespace" at ``WHITE``,
    "utf8_split_whitespace" where ``str.split`` does.
    """
    import pyarrow.compute as pc

    lists = pc.call_function(split, [pc.fill_null(texts, "")])
    words = lists.flatten()
    real = pc.greater(pc.binary_length(words), 0)  # white space at the ends of a text leaves empty words
    before = np.concatenate([[0], np.cumsum(real.to_numpy(zero_copy_only=False), dtype=np.int64)])
    ends = np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False), dtype=np.int64)
    coded = words.filter(real).dictionary_encode()
    return coded.indices.to_numpy(zero_copy_only=False), np.diff(before[ends], prepend=0), coded.dictionary


def annotate(docs: DataFrame, column: str, fields: list, start: Callable[[], Callable[[list], list]]) -> DataFrame:
    """``docs`` with columns computed in Arrow batches from one column.

    ``start()`` runs once a task and gives the function from some of a batch's
    values to the values of ``fields``.  A column of ``docs`` with the name of a new one is
    replaced.
    """
    added = {f.name.lower() for f in fields}
    kept = [c for c in docs.columns if c.lower() not in added]
    source = fresh(docs, "source")
    rows = docs.select(*[F.col(f"`{c}`") for c in kept], F.col(f"`{column}`").alias(source))
    out = T.StructType([*[rows.schema[c] for c in kept], *fields])

    def run(batches):
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_type

        work = start()
        for batch in batches:
            made = [[] for _ in fields]
            for part in slices(batch.column(len(kept)).to_pylist()):
                for whole, some in zip(made, work(part), strict=True):
                    whole.extend(some)
            arrays = [pa.array(x, to_arrow_type(f.dataType)) for x, f in zip(made, fields, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(kept)], *arrays], names=out.names)

    return rows.mapInArrow(run, out)
