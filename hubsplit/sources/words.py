"""Undirected pairs of successive words in one pass over the texts: words are found in the bytes of a batch, pairs leave as 64-bit numbers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import stored
from ..session import ship

#: Words looked at together, of whose equal pairs one leaves; buckets of pairs (as a power of two), each settled at once; rows that leave together.
TOGETHER, BUCKET_BITS, ROWS = 1 << 21, 10, 1 << 16
BUCKETS = 1 << BUCKET_BITS


def letter_table(spark: SparkSession) -> np.ndarray:
    """For each code point, whether the JVM's \\p{L} takes it: one row, so both ways of finding words agree on every letter."""
    points = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    runs = spark.createDataFrame([(points,)], "s string").select(F.regexp_extract_all("s", F.lit(r"([\p{L}]+)"), F.lit(1))).first()[0]
    table = np.zeros(0x110000, bool)
    for run in runs:
        table[[ord(x) for x in run]] = True
    return table


def words_of(texts: pa.Array, letter: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """The words of all texts in order, and for each whether another of the same text follows."""
    if not len(texts):
        return pa.array([], pa.large_string()), np.zeros(0, bool)
    texts = texts.cast(pa.large_string())
    at = np.frombuffer(texts.buffers()[1], "int64")[texts.offset : texts.offset + len(texts) + 1]
    whole = texts.buffers()[2]
    data = np.frombuffer(whole, "uint8")[at[0] : at[-1]] if whole is not None else np.zeros(0, "uint8")
    at = np.unique(at - at[0])  # empty texts and nulls hold no bytes
    if not len(data):
        return pa.array([], pa.large_string()), np.zeros(0, bool)
    ok = np.append(letter[:128], np.zeros(128, bool))[data]
    lead = np.flatnonzero(data >= 0xC0)
    if len(lead):
        first = data[lead].astype("int64")
        more = 1 + (first >= 0xE0) + (first >= 0xF0)  # bytes after the first
        point = first & (0x3F >> more)
        for k in (1, 2, 3):
            has = more >= k
            point[has] = point[has] << 6 | (data[lead[has] + k] & 0x3F)
        yes = letter[point]
        for k in (0, 1, 2, 3):
            ok[lead[yes & (more >= k)] + k] = True
    begins, ends = ok.copy(), ok.copy()
    begins[1:] &= ~ok[:-1]
    ends[:-1] &= ~ok[1:]
    begins[at[:-1]] = ok[at[:-1]]
    ends[at[1:] - 1] = ok[at[1:] - 1]
    begin, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    offsets = np.append(0, np.cumsum(end - begin))
    found = pa.Array.from_buffers(pa.large_string(), len(begin), [None, pa.py_buffer(offsets), pa.py_buffer(data[ok])])
    follows = np.ones(len(begin), bool)
    last = np.searchsorted(begin, at[1:]) - 1  # of each text; a text without words repeats the one before
    follows[last[last >= 0]] = False
    return found, follows


def mixed(x: np.ndarray) -> np.ndarray:
    """Each 64-bit number through a one-to-one scrambling."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def numbers_of(words: pa.Array, seed: int) -> np.ndarray:
    """A 64-bit number for each word (large_string, from its array's start): its bytes, each times a factor of its place and of the seed, summed."""
    at = np.frombuffer(words.buffers()[1], "int64")[: len(words) + 1]
    size = np.diff(at)
    place = np.arange(at[-1]) - np.repeat(at[:-1], size)
    factor = mixed(np.arange(1, size.max(initial=0) + 1).astype("uint64") * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed))
    each = (np.frombuffer(words.buffers()[2], "uint8")[: at[-1]].astype("uint64") + np.uint64(1)) * factor[place]
    return mixed(np.add.reduceat(each, at[:-1])).view("int64")


def by_bucket(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order that brings equal buckets together (by a number's upper bits), and where each bucket begins in it."""
    bucket = (key.view("uint64") >> np.uint64(64 - BUCKET_BITS)).astype("uint16")
    return np.argsort(bucket, kind="stable"), np.append(0, np.cumsum(np.bincount(bucket, minlength=BUCKETS)))


def keyed(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return mixed(a.view("uint64") ^ (b.view("uint64") * np.uint64(0x9E3779B97F4A7C15))).view("int64")


def lots(words: list[pa.Array], follows: list[np.ndarray], seed: int) -> Iterator[pa.RecordBatch]:
    """(bucket, numbers, words): different pairs of a lot of words by bucket, as bytes; then its different words by bucket, with their lengths."""
    coded = pa.chunked_array(words, pa.large_string()).combine_chunks().dictionary_encode()
    known, n = coded.dictionary, len(coded.dictionary)
    numbers = numbers_of(known, seed)
    code = coded.indices.to_numpy().astype("int64")
    x, y = code[:-1], code[1:]
    own = np.concatenate(follows)[:-1] & (x != y)
    x, y = x[own], y[own]
    pair = np.sort(np.minimum(x, y) * n + np.maximum(x, y))
    pair = pair[np.append(True, pair[1:] != pair[:-1])] if len(pair) else pair
    x, y = numbers[pair // n], numbers[pair % n]
    a, b = np.minimum(x, y), np.maximum(x, y)
    order, at = by_bucket(keyed(a, b))
    both = np.stack([a[order], b[order]], axis=1)
    full = np.flatnonzero(np.diff(at))
    yield from small({"bucket": pa.array(full, "int32"), "numbers": [both[at[i] : at[i + 1]].tobytes() for i in full], "words": pa.nulls(len(full), pa.binary())})
    order, at = by_bucket(numbers)
    sorted_ = known.take(pa.array(order)).cast(pa.large_string())
    to, text = np.frombuffer(sorted_.buffers()[1], "int64")[: n + 1], memoryview(sorted_.buffers()[2])
    head = np.stack([numbers[order], np.diff(to)], axis=1)
    full = np.flatnonzero(np.diff(at))
    yield from small({"bucket": pa.array(full + BUCKETS, "int32"), "numbers": [head[at[i] : at[i + 1]].tobytes() for i in full], "words": [bytes(text[to[at[i]] : to[at[i + 1]]]) for i in full]})


def small(columns: dict) -> Iterator[pa.RecordBatch]:
    whole = pa.table(columns, schema=pa.schema([("bucket", pa.int32()), ("numbers", pa.binary()), ("words", pa.binary())]))
    yield from whole.to_batches(64)


def settled(bucket: int, rows: list[tuple[bytes, bytes | None]]) -> tuple[np.ndarray, np.ndarray]:
    """The different pairs of a bucket; of a bucket of words nothing, or one pair of equal numbers if two of its words share a number."""
    both = np.frombuffer(b"".join(x for x, _ in rows), "int64").reshape(-1, 2)
    if bucket >= BUCKETS:
        text = pa.py_buffer(b"".join(x for _, x in rows))
        offsets = pa.py_buffer(np.append(0, np.cumsum(both[:, 1])))
        different = len(pa.Array.from_buffers(pa.large_binary(), len(both), [None, offsets, text]).unique())
        shared = both[:1, 0] if different != len(np.unique(both[:, 0])) else both[:0, 0]
        return shared, shared
    key = keyed(a := both[:, 0].copy(), b := both[:, 1].copy())
    order = np.argsort(key)
    same_key = key[order][1:] == key[order][:-1]
    same = (a[order][1:] == a[order][:-1]) & (b[order][1:] == b[order][:-1])
    if (same_key & ~same).any():  # equal pairs may lie apart
        order = np.lexsort((b, a))
        same = (a[order][1:] == a[order][:-1]) & (b[order][1:] == b[order][:-1])
    keep = order[np.append(True, ~same)]
    return a[keep], b[keep]


def next_word_pairs(texts: DataFrame) -> DataFrame:
    """(pairs) as stored bytes of 64-bit numbers: each pair of different words that follow one another somewhere in ``texts`` (text), once, in one order only.

    Words are the runs of letters of the lower-case text. Their numbers are hashes; the words travel along once for each lot, and a seed under which two words share a number is given up.
    """
    spark = texts.sparkSession
    ship(spark)
    letter = spark.sparkContext.broadcast(np.packbits(letter_table(spark)).tobytes())
    for seed in range(8):

        def pairs(batches: Iterator[pa.RecordBatch], seed: int = seed) -> Iterator[pa.RecordBatch]:
            table = np.unpackbits(np.frombuffer(letter.value, "uint8")).astype(bool)
            words, follows, n = [], [], 0
            for batch in batches:
                found, next_ = words_of(batch.column(0), table)
                words.append(found)
                follows.append(next_)
                n += len(found)
                if n >= TOGETHER:
                    yield from lots(words, follows, seed)
                    words, follows, n = [], [], 0
            if n:
                yield from lots(words, follows, seed)

        def different(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            at, rows = None, []
            for batch in batches:
                for bucket, numbers, words in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                    if bucket != at and rows:
                        yield from packed_pairs(*settled(at, rows))
                        rows = []
                    at = bucket
                    rows.append((numbers, words))
            if rows:
                yield from packed_pairs(*settled(at, rows))

        made = texts.select(F.lower("text")).mapInArrow(pairs, "bucket int, numbers binary, words binary").repartition("bucket").sortWithinPartitions("bucket")
        found = stored(made.mapInArrow(different, "pairs binary, shared boolean"))
        if not found.filter("shared").count():
            return found.select("pairs")
    raise ValueError("no seed keeps the words apart")


def packed_pairs(a: np.ndarray, b: np.ndarray) -> Iterator[pa.RecordBatch]:
    """(pairs, shared): all a and then all b of so many rows; shared: the pairs are of equal numbers."""
    for i in range(0, len(a), ROWS):
        x, y = a[i : i + ROWS], b[i : i + ROWS]
        yield pa.RecordBatch.from_pydict({"pairs": [x.tobytes() + y.tobytes()], "shared": [bool((x == y).any())]})
