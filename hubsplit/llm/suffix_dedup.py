"""Removal of repeated byte strings with column-wise construction over many documents.

Every string of ``least`` bytes names one anchor by its content: the least k-gram hash inside it. Equal strings name equal
anchors at equal offsets, so strings that long or longer can only repeat within the group of one anchor hash, and a hash met
once ends the search. An anchor's context runs from the first string that names it to the end of the last string of
``span`` bytes. The different contexts of a group, aligned at their anchors, form a collection whose suffixes are sorted column by
column from the right: each round inserts one symbol of every context, updates the order of the suffixes and their
common prefixes with their neighbours in it. Only suffixes of the current column are kept, as no others can match. A string
repeats where the common prefix with a neighbour is as long as it is; nothing is removed but by these common prefixes, or, in groups of over
``group_limit`` different contexts, by 128-bit names of the strings in a shuffle of their own.

Contexts carry a 128-bit name too. Contexts of one name are taken for equal, travel once and enter the rounds as two rows.
The rounds run over sorted rows that each task reads in sequence, some thousand contexts at a time. Anchors are found twice, by
content, as that is cheaper than to store them.

Beside the strings of ``span`` bytes, ``n_repeated`` counts the bytes of repeated passages: strings of over ``words`` words
(``words`` words with what separates them, and the first byte of the next one) and ``least`` bytes at least.

Defined results: null text is empty; texts below ``span`` bytes lose nothing; repeated rows repeat their text and
lose all of it that is long enough, as any copy does; documents are told apart by (doc_id, text hash), so a null or repeated
doc_id does no harm; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ASCII_SPACE, claim, release, table, written

SPAN = 400
LEAST = 256
WORDS = 50
GRAM = 64
GROUP_LIMIT = 20_000
_BLOCK = 1 << 18  # bytes per step through a document
_PLACE = np.uint64((1 << 20) - 1)
_PAD = 256
_NEVER = 1 << 14
_BASE = 0x9E3779B97F4A7C15  # odd, so it has an inverse modulo 2**64
_IS_SPACE = np.isin(np.arange(_PAD + 1), [*ASCII_SPACE.encode(), _PAD])
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _power_table(n: int) -> tuple[np.ndarray, np.ndarray]:
    if n not in _powers:
        with np.errstate(over="ignore"):
            up, down = np.full(n, _BASE, np.uint64), np.full(n, pow(_BASE, -1, 1 << 64), np.uint64)
            up[0] = down[0] = 1
            _powers[n] = np.multiply.accumulate(up), np.multiply.accumulate(down)
    return _powers[n]


def gram_hashes(data: np.ndarray, k: int) -> np.ndarray:
    up, down = _power_table(_BLOCK + 2 * SPAN + 64 if len(data) < _BLOCK + 2 * SPAN + 64 else len(data) + 1)
    with np.errstate(over="ignore"):
        sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(data.astype(np.uint64) * up[: len(data)], out=sums[1:])
        g = (sums[k:] - sums[:-k]) * down[: len(data) - k + 1]
        g ^= g >> np.uint64(32)
        g *= np.uint64(0xD6E8FEB86659FD93)
        g ^= g >> np.uint64(29)
        return g


def sliding_min(a: np.ndarray, w: int) -> np.ndarray:
    n = len(a)
    size = -(-n // w) * w
    padded = np.full(size, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = a
    rows = padded.reshape(-1, w)
    ahead = np.minimum.accumulate(rows, axis=1).ravel()
    behind = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - w + 1], ahead[w - 1 : n])


def anchors(data: bytes, least: int, k: int) -> tuple[np.ndarray, ...]:
    """(hash, place, first, last): the anchors of all strings of ``least`` bytes, and the run of string starts that name each."""
    out, w = [], least - k + 1
    whole = np.frombuffer(data, np.uint8)
    for at in range(0, max(len(data) - least + 1, 0), _BLOCK):
        g = gram_hashes(whole[at : at + _BLOCK + least - 1], k)
        smallest = sliding_min((g & ~_PLACE) | np.arange(len(g), dtype=np.uint64), w)
        first = np.flatnonzero(np.concatenate([[True], smallest[1:] != smallest[:-1]]))
        place = (smallest[first] & _PLACE).astype(np.int64)
        out.append((g[place].astype(np.int64), place + at, first + at, np.append(first[1:], len(smallest)) - 1 + at))
    return tuple(np.concatenate(x) if out else np.empty(0, np.int64) for x in (zip(*out, strict=True) if out else [[]] * 4))


def context_name(before: int, context: bytes) -> bytes:
    return xxhash.xxh3_128_digest(b"%d " % before + context)


def passage_ends(symbols: np.ndarray, starts: int, span: int = SPAN, least: int = LEAST, words: int = WORDS) -> np.ndarray:
    """symbols: a row for each context, padded. For the first ``starts`` columns: where the passage from there ends, 0 where it has
    below ``least`` bytes, or ``span`` and more, or no end in the context."""
    space = _IS_SPACE[symbols]
    begins = ~space
    begins[:, 1:] &= space[:, :-1]
    number = np.cumsum(begins, axis=1, dtype=np.int16)
    row, column = np.nonzero(begins)
    at = np.zeros((len(symbols), int(number.max(initial=0)) + words + 1), np.int32)
    at[row, number[row, column]] = column + 1
    ends = np.take_along_axis(at, np.maximum(number[:, :starts], 0) + words, axis=1)
    length = ends - np.arange(starts)
    return np.where(space[:, :starts] | (length < least) | (length >= span), 0, ends)


def common_prefixes(group: np.ndarray, symbols: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Column-wise construction. symbols: a row for each column of the alignment, a place in it for each context; group: ascending
    group number of each context. Yields, from the last column to the first, (column, order of the suffixes that begin there, longest common
    prefix of each of them with a neighbour of its group)."""
    n = symbols.shape[1]
    group = np.unique(group, return_inverse=True)[1].astype(np.uint16 if n < 1 << 16 else np.int64)
    inside = group[1:] == group[:-1]
    order = np.arange(n)
    common = np.zeros(n + 1, np.int32)  # with the predecessor in order; the last is a sentinel
    for column in range(symbols.shape[0] - 1, -1, -1):
        symbol = symbols[column][order]
        by_symbol = np.argsort(symbol, kind="stable")
        move = by_symbol[np.argsort(group[by_symbol], kind="stable")]
        symbol = symbol[move]
        same = np.flatnonzero(inside & (symbol[1:] == symbol[:-1])) + 1
        fresh = np.zeros(n + 1, np.int32)
        if len(same):
            before, now = move[same - 1] + 1, move[same]
            shortest = common[now].copy()
            far = np.flatnonzero(now > before)
            if len(far):
                bounds = np.empty(2 * len(far), np.int64)
                bounds[0::2], bounds[1::2] = before[far], now[far] + 1
                shortest[far] = np.minimum.reduceat(common, bounds)[::2]
            fresh[same] = shortest + 1
        # rows of a group start from nothing in common, so the first column gives 1 where symbols agree
        order, common = order[move], fresh
        yield column, order, np.maximum(common[:n], common[1:])


def repeated_in_groups(group: np.ndarray, contexts: list[bytes], left: np.ndarray, starts: np.ndarray, span: int = SPAN, least: int = LEAST, k: int = GRAM, words: int = WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each context (a row) and each column of the alignment up to the anchor: does the string of ``span`` bytes from there occur in
    another row of the group, does the passage from there, and the passage's end. left: bytes of the context before its anchor; starts: how many of them, from its first, count."""
    n, reach = len(contexts), least - k
    rows = np.full((n, span + reach), _PAD, np.uint16)
    for row, context, offset in zip(rows, contexts, (reach - left).tolist(), strict=True):
        row[offset : offset + len(context)] = np.frombuffer(context, np.uint8)
    ends = passage_ends(rows, reach + 1, span, least, words)
    needs = np.ascontiguousarray(np.where(ends > 0, ends - np.arange(reach + 1), _NEVER).T)
    whole, passage = np.zeros((n, reach + 1), bool), np.zeros((n, reach + 1), bool)
    for column, order, longest in common_prefixes(group, np.ascontiguousarray(rows.T)):
        if column <= reach:
            whole[order[longest >= span], column] = True
            passage[order[longest >= needs[column][order]], column] = True
    start = np.arange(reach + 1) - (reach - left)[:, None]
    own = (start >= 0) & (start < starts[:, None])
    size = np.fromiter(map(len, contexts), np.int64, n)
    return whole & own & (start + span <= size[:, None]), passage & own, ends


def _anchor_hashes(least: int, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("suffix dedup")
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                found = [anchors(t, least, k)[0] for t in whole.column(0).slice(at, 512).cast(pa.binary()).to_pylist() if t and len(t) >= least]
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found))], ["h"])

    return run


def _contexts(span: int, least: int, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("suffix dedup")
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                batch = whole.slice(at, 512)
                cols: list[list] = [[] for _ in range(7)]
                for doc_id, text_hash, text in zip(*[c.to_pylist() for c in batch.columns[:2]], batch.column(2).cast(pa.binary()).to_pylist(), strict=True):
                    if not text or len(text) < least:
                        continue
                    h, place, first, last = anchors(text, least, k)
                    n = len(h)
                    names = [context_name(p - a, text[a : b + span]) for p, a, b in zip(place.tolist(), first.tolist(), last.tolist(), strict=True)]
                    for column, values in zip(cols, ([doc_id] * n, [text_hash] * n, h, names, place, first, last), strict=True):
                        column.append(values)
                if not cols[0]:
                    continue
                flat = [pa.array([x for part in c for x in part], t) for c, t in zip(cols[:2], (batch.column(0).type, pa.int64()), strict=True)]
                flat += [pa.array(np.concatenate(cols[2])), pa.array([x for part in cols[3] for x in part], pa.binary())]
                flat += [pa.array(np.concatenate(cols[5])), pa.array((np.concatenate(cols[4]) - np.concatenate(cols[5])).astype(np.int32)), pa.array((np.concatenate(cols[6]) - np.concatenate(cols[5])).astype(np.int32))]
                yield pa.RecordBatch.from_arrays(flat, ["doc_id", "text_hash", "h", "c", "first", "before", "more"])

    return run


def _cut_out(span: int):
    """Rows (doc_id, text_hash, text, marks) -> a row for each marked context, with its bytes and its name. Repeated rows come one after the other and count once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("suffix dedup")
        seen = None
        for whole in batches:
            for at in range(0, whole.num_rows, 64):
                batch = whole.slice(at, 64)
                rows = []
                for doc_id, text_hash, text, marks in zip(*[c.to_pylist() for c in batch.columns[:2]], batch.column(2).cast(pa.binary()).to_pylist(), batch.column(3).to_pylist(), strict=True):
                    if seen == (doc_id, text_hash):
                        continue
                    seen = doc_id, text_hash
                    for m in marks:
                        context = text[m["first"] : m["first"] + m["more"] + span]
                        rows.append((m["h"], context_name(m["before"], context), m["hot"], m["twin"], m["before"], m["more"], context))
                if rows:
                    kinds = (pa.int64(), pa.binary(), pa.bool_(), pa.bool_(), pa.int32(), pa.int32(), pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], ["h", "c", "hot", "twin", "before", "more", "context"])

    return run


_FOUND = "array<struct<kind:int,s:int,e:int>>"


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for s, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def _decide(span: int, least: int, k: int, words: int, batch_rows: int):
    """Rows sorted by h -> (h, c, found): the spans of bytes, from the context's begin, that repeated strings (kind 0) and passages (kind 1) cover; whole groups at a time."""

    def spans(t: pa.Table) -> pa.RecordBatch:
        twin = t["twin"].to_numpy()
        row = np.repeat(np.arange(len(twin)), 1 + twin)  # a context that occurs more than once enters as two rows
        h = t["h"].to_numpy()[row]
        group = np.cumsum(np.concatenate([[0], h[1:] != h[:-1]]))
        contexts = t["context"].to_pylist()
        before = t["before"].to_numpy()
        whole, passage, ends = repeated_in_groups(group, [contexts[i] for i in row.tolist()], before[row], t["more"].to_numpy()[row] + 1, span, least, k, words)
        first = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
        whole, passage, ends, shift = whole[first], passage[first], ends[first], least - k - before
        edge = np.diff(np.pad(whole, ((0, 0), (1, 1))).astype(np.int8), axis=1)
        (i, low), high = np.nonzero(edge == 1), np.nonzero(edge == -1)[1] - 1 + span
        x, at = np.nonzero(passage)
        to = ends[x, at]
        new = np.concatenate([[True], (x[1:] != x[:-1]) | (at[1:] > to[:-1])]) if len(x) else np.zeros(0, bool)
        begin = np.flatnonzero(new)
        end = np.append(begin[1:], len(x))[: len(begin)] - 1
        owner = np.concatenate([i, x[begin]])
        order = np.argsort(owner, kind="stable")
        parts = np.repeat([0, 1], [len(i), len(begin)]), np.concatenate([low, at[begin]]) - shift[owner], np.concatenate([high, to[end]]) - shift[owner]
        keep, offset = np.unique(owner[order], return_index=True)
        found = pa.StructArray.from_arrays([pa.array(c[order].astype(np.int32)) for c in parts], ["kind", "s", "e"])
        picked = t.select(["h", "c"]).take(pa.array(keep)).combine_chunks()
        columns = [c.chunk(0) if c.num_chunks else pa.array([], c.type) for c in picked.columns]
        return pa.RecordBatch.from_arrays([*columns, pa.ListArray.from_arrays(pa.array(np.append(offset, len(order)).astype(np.int32)), found)], ["h", "c", "found"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("suffix dedup")
        held: pa.Table | None = None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            held = t if held is None else pa.concat_tables([held, t])
            while held.num_rows >= batch_rows:
                h = held["h"].to_numpy()
                end = int(np.searchsorted(h, h[batch_rows - 1]))
                end = end or int(np.searchsorted(h, h[0], side="right"))
                if end == held.num_rows:
                    break  # the last group may go on
                yield spans(held.slice(0, end))
                held = held.slice(end)
        if held is not None and held.num_rows:
            yield spans(held)

    return run


def _strings(span: int, least: int, words: int):
    """A row for each string and passage of a context: (h, c, j, n, w, s, many)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for h, c, twin, before, more, context in zip(*[batch.column(n).to_pylist() for n in ("h", "c", "twin", "before", "more", "context")], strict=True):
                at = [(s, span) for s in range(more + 1) if s + span <= len(context)]
                ends = passage_ends(np.frombuffer(context, np.uint8)[None, :], more + 1, span, least, words)[0]
                at += [(s, e - s) for s, e in enumerate(ends.tolist()) if e]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([h] * len(at), pa.int64()),
                        pa.array([c] * len(at), pa.binary()),
                        pa.array([before - s for s, _ in at], pa.int32()),
                        pa.array([n for _, n in at], pa.int32()),
                        pa.array([xxhash.xxh3_128_digest(context[s : s + n]) for s, n in at], pa.binary()),
                        pa.array([s for s, _ in at], pa.int32()),
                        pa.array([1 + twin] * len(at), pa.int64()),
                    ],
                    ["h", "c", "j", "n", "w", "s", "many"],
                )

    return run


def _doc_key() -> list[Column]:
    """Join keys that are never null; doc_id itself is compared beside them."""
    return [F.col("text_hash"), F.xxhash64("doc_id")]


def _with_docs(docs: DataFrame, other: DataFrame, how: str) -> DataFrame:
    other = other.select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_t"), F.xxhash64("doc_id").alias("_k"), *[c for c in other.columns if c not in ("doc_id", "text_hash")])
    return docs.join(other, (F.col("text_hash") == F.col("_t")) & (F.xxhash64("doc_id") == F.col("_k")) & F.col("doc_id").eqNullSafe(F.col("_d")), how)


def repeated_spans(docs: DataFrame, span: int = SPAN, k: int = GRAM, least: int = LEAST, words: int = WORDS, group_limit: int = GROUP_LIMIT, batch_rows: int = 6000) -> DataFrame:
    """docs: doc_id, text_hash, text. (doc_id, text_hash, spans): bytes that repeated strings (kind 0) or passages (kind 1) cover, as structs of kind, s and e (exclusive)."""
    if not k <= least <= span:
        raise ValueError("gram <= least <= span is needed")
    spark, kind = docs.sparkSession, docs.schema["doc_id"].dataType.simpleString()
    shared = written(docs.select("text").mapInArrow(_anchor_hashes(least, k), "h long").groupBy("h").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("h"))
    release(spark)
    # above an exchange of its own, the join with a very frequent anchor can be split by the adaptive skew join
    named = docs.select("doc_id", "text_hash", "text").mapInArrow(_contexts(span, least, k), f"doc_id {kind}, text_hash long, h long, c binary, first long, before int, more int")
    found = written(named.join(shared, "h", "left_semi"))
    release(spark)
    contexts = written(found.groupBy("h", "c").agg((F.count(F.lit(1)) > 1).alias("twin"), F.min_by(F.struct("doc_id", "text_hash", "first", "before", "more"), F.struct("doc_id", "text_hash", "first")).alias("x")))
    release(spark)
    hot = contexts.groupBy("h").count().filter(F.col("count") > group_limit).select("h", F.lit(True).alias("hot"))
    marks = contexts.join(written(hot), "h", "left").select("x.doc_id", "x.text_hash", F.struct("h", F.coalesce("hot", F.lit(False)).alias("hot"), "twin", "x.first", "x.before", "x.more").alias("m"))
    marks = marks.groupBy("doc_id", "text_hash").agg(F.collect_list("m").alias("marks"))
    cut_out = _with_docs(docs, marks, "inner").select("doc_id", "text_hash", "text", "marks").mapInArrow(_cut_out(span), "h long, c binary, hot boolean, twin boolean, before int, more int, context binary")
    cold = cut_out.filter("not hot").drop("hot").repartition("h").sortWithinPartitions("h").mapInArrow(_decide(span, least, k, words, batch_rows), f"h long, c binary, found {_FOUND}")
    strings = cut_out.filter("hot").drop("hot").mapInArrow(_strings(span, least, words), "h long, c binary, j int, n int, w binary, s int, many long")
    twice = strings.groupBy("h", "j", "n", "w").agg(F.sum("many").alias("many")).filter("many > 1").select("h", "j", "n", "w")
    covered = F.struct(F.when(F.col("n") == span, 0).otherwise(1).alias("kind"), "s", (F.col("s") + F.col("n")).alias("e"))
    warm = strings.join(twice, ["h", "j", "n", "w"], "left_semi").groupBy("h", "c").agg(F.collect_list(covered).alias("found"))
    verdicts = written(cold.unionByName(warm))
    release(spark)
    own = found.select("h", "c", "doc_id", "text_hash", "first").join(verdicts, ["h", "c"])
    moved = F.transform("found", lambda f: F.struct(f["kind"].alias("kind"), (f["s"] + F.col("first")).alias("s"), (f["e"] + F.col("first")).alias("e")))
    return own.groupBy("doc_id", "text_hash").agg(F.flatten(F.collect_list(moved)).alias("spans"))


def _remove(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("suffix dedup")
        for batch in batches:
            rows = []
            texts = batch.column(1).cast(pa.binary()).to_pylist()
            for doc_id, text, spans in zip(batch.column(0).to_pylist(), texts, batch.column(2).to_pylist(), strict=True):
                runs = merged([(x["s"], x["e"]) for x in spans or [] if x["kind"] == 0])
                repeated = sum(e - s for s, e in merged([(x["s"], x["e"]) for x in spans or []]))
                kept, at = [], 0
                for s, e in runs:
                    kept.append(text[at:s])
                    at = e
                left = b"".join([*kept, text[at:]])
                rows.append((doc_id, len(text), len(text) - len(left), len(runs), hashlib.sha256(left).hexdigest(), repeated, left))
            kinds = (batch.column(0).type, pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.binary())
            names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_repeated", "kept"]
            columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 7, kinds, strict=True)]
            yield pa.RecordBatch.from_arrays(columns[: 6 + with_text], names[: 6 + with_text])

    return run


def remove_repeats(docs: DataFrame, span: int = SPAN, with_text: bool = False, **options) -> DataFrame:
    """One row per document: sizes, digest, bytes in repeated strings or passages and, with_text, the bytes that are left (they may cut a character)."""
    text = F.coalesce("text", F.lit(""))
    keyed = docs.select("doc_id", F.xxhash64(text).alias("text_hash"), text.alias("text"))
    joined = _with_docs(keyed, repeated_spans(keyed, span, **options), "left").select("doc_id", "text", "spans")
    kind = docs.schema["doc_id"].dataType.simpleString()
    return joined.mapInArrow(_remove(with_text), f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_repeated long" + ", kept binary" * with_text)


def op4_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents", "doc_id", "text"))
