"""Packing by power-of-two decomposition.

A document of n tokens is cut into pieces whose lengths are the binary digits of n (as many pieces of ``context``
tokens as fit, then falling powers of two). A piece is a sequence of its own in the bucket of its length, so no sequence
crosses documents and none needs padding.

Defined results: null and empty texts consist of the end id alone (one piece of length 1); repeated rows are packed
each on its own; tokens come from whole texts; other columns are ignored. sequence_id joins the number of the row's
partition and a running number there, so a task that is run again gives the same ids.
"""

from __future__ import annotations

import re
import unicodedata
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import claim, table

CONTEXT = 2048
END_ID = 1
VOCABULARY = "word_bpe_49k.json"
#: Words of a generation of remembered ids; two generations are held.
_CACHE_LIMIT = 250_000
_encoders: dict = {}


def vocabulary_path(name: str) -> str:
    from hubsplit import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _latin(*kinds: str) -> str:
    """Regular-expression class body of the characters below U+0250 of these general categories."""
    return "".join(re.escape(c) for c in map(chr, range(0x250)) if unicodedata.category(c)[0] in kinds)


#: Texts of these characters alone need no normal form, and lower-case character by character.
_PLAIN = re.compile("[\t\n\x0b\x0c\r -~\u00a1-\u012f\u0131-\u024f]*")
#: How the vocabulary's own file says that normalised text splits into words; white space goes.
_WORD = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{_latin('L')}]+|[{_latin('N')}]|[^\\s{_latin('L', 'N')}]+")


class WordEncoder:
    """Token ids of whole texts, with the ids of words remembered.

    Words are looked up one by one only in plain Latin texts without special tokens; new ones are encoded together, and the
    ids of each end with the only id of a word end. Any other text goes to the tokenizer whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def learn(self, words: list[str]) -> None:
        for at in range(0, len(words), 20_000):
            part = words[at : at + 20_000]
            ids = np.array(self.tokenizer.encode_batch_fast([" ".join(part)], add_special_tokens=False)[0].ids, "<u4")
            ends = (np.flatnonzero(self.ends[ids]) + 1) * 4
            if len(ends) != len(part):
                for word in part:
                    self.known[word] = self.whole(word)
                continue
            data, start = ids.tobytes(), 0
            for word, end in zip(part, ends.tolist(), strict=True):
                self.known[word] = data[start:end]
                start = end

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def encode(self, texts: list[str]) -> list[bytes]:
        plain = [_PLAIN.fullmatch(t) is not None and not any(s in t for s in self.special) for t in texts]
        split = [_WORD.findall(t.lower()) if p else None for t, p in zip(texts, plain, strict=True)]
        if len(self.known) > _CACHE_LIMIT:
            self.older, self.known = self.known, {}
        known, older = self.known, self.older
        new = set(chain.from_iterable(words for words in split if words)) - known.keys()
        met = new & older.keys()
        known.update((w, older[w]) for w in met)
        self.learn(list(new - met))
        return [self.whole(t) if words is None else b"".join(map(known.__getitem__, words)) for t, words in zip(texts, split, strict=True)]


def encoder(path: str) -> WordEncoder:
    if path not in _encoders:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def piece_lengths(n: int, context: int = CONTEXT) -> list[int]:
    """Binary decomposition of n with no piece above context (a power of two)."""
    rest = n % context
    return [context] * (n // context) + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def pack(docs: DataFrame, vocabulary: str | None = None, context: int = CONTEXT, with_tokens: bool = False) -> DataFrame:
    """One row per piece; with_tokens adds the ids themselves (column tokens)."""
    if context & (context - 1):
        raise ValueError("context must be a power of two")
    path = vocabulary or vocabulary_path(VOCABULARY)
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", tokens array<int>" * with_tokens
    end = np.array([END_ID], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 33
        for whole in batches:
            claim("packing", _encoders.clear)
            for at in range(0, whole.num_rows, 1024):
                batch = whole.slice(at, 1024)
                out: list[list] = [[] for _ in range(8)]
                texts = [t or "" for t in batch.column(1).to_pylist()]
                for doc_id, ids in zip(batch.column(0).to_pylist(), encoder(path).encode(texts), strict=True):
                    ids += end
                    n, start = len(ids) // 4, 0
                    for length in piece_lengths(n, context):
                        piece = ids[4 * start : 4 * (start + length)]
                        values = (doc_id, start, length, zlib.crc32(piece), n, number, 0, np.frombuffer(piece, "<u4").astype(np.int32) if with_tokens else None)
                        for column, value in zip(out, values, strict=True):
                            column.append(value)
                        start += length
                        number += 1
                columns = [pa.array(c, pa.int64()) for c in out[:7]] + ([pa.array(out[7], pa.list_(pa.int32()))] if with_tokens else [])
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "tokens"][: len(columns)])

    packed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)
    return packed.withColumn("bucket", F.log2("length").cast("int"))


def write_buckets(docs: DataFrame, path: str, **options) -> None:
    """Token sequences in one folder per length bucket, ready for batches of equal length."""
    pack(docs, with_tokens=True, **options).write.partitionBy("bucket").mode("overwrite").parquet(path)


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents", "doc_id", "text"))
