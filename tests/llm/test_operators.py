"""Each operator against brute force on small fixtures: nulls, empty and long texts, ties, repeated rows, empty tables, extra columns."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from hubsplit.llm import decontamination, exact_dedup, language_model, line_dedup, near_dedup, packing, pii, suffix_dedup, token_counts, toxicity
from hubsplit.session import ship

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, digest string, h long, score double"


@pytest.fixture(scope="module", autouse=True)
def shipped(spark):
    ship(spark)


def docs(spark, texts, ids=None):
    rows = [(i, t, "en", "s", 0, "x", 1, 0.0) for i, t in zip(ids or range(len(texts)), texts, strict=True)]
    return spark.createDataFrame(rows, SCHEMA)


def words_text(rng, n):
    return " ".join("".join(rng.choice("abcdefg") for _ in range(rng.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(4)
    base = [words_text(rng, 60) for _ in range(12)]
    near = [b + " end" for b in base[:4]]
    return [*base, *near, *base[:3], None, "", "  \n\t", words_text(rng, 4000), "Ünï çödé TEXT"]


def test_exact_dedup(spark, texts):
    got = {r["doc_id"]: r for r in exact_dedup.exact_groups(docs(spark, texts), counters=3).collect()}
    norm = {i: "".join(c for c in (t or "") if c not in " \t\n\v\f\r") for i, t in enumerate(texts)}
    groups = collections.defaultdict(list)
    for i, n in norm.items():
        groups[n].append(i)
    for i, n in norm.items():
        keep = min(groups[n], key=lambda j: (-len(texts[j] or ""), j))
        assert (got[i]["keep_id"], got[i]["group_size"], got[i]["kept"]) == (keep, len(groups[n]), keep == i)
        assert got[i]["text_sha256"] == hashlib.sha256(n.encode()).hexdigest()


def test_exact_dedup_repeated_rows_and_empty(spark):
    df = docs(spark, ["a b", "a b", None, "ab "], [7, 7, None, 9])
    assert exact_dedup.exact_groups(df).filter("kept").count() == 2
    kept = exact_dedup.drop_exact_duplicates(df)
    assert kept.columns == df.columns and kept.count() == 2
    assert exact_dedup.exact_groups(df.limit(0)).count() == 0


def test_misra_gries_keeps_every_frequent_key():
    keys = [b"a"] * 40 + [bytes([i]) for i in range(60)]
    random.Random(1).shuffle(keys)
    assert b"a" in exact_dedup.misra_gries(keys, 3)


def brute_fingerprint(text):
    ws = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
    shingles = [b" ".join(ws[i : i + 3]) for i in range(len(ws) - 2)] or ([b" ".join(ws)] if ws else [])
    hs = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


@pytest.mark.parametrize("limit", [4096, 1])
def test_near_dedup(spark, texts, limit):
    got = {r["doc_id"]: r for r in near_dedup.near_groups(docs(spark, texts), bucket_limit=limit).collect()}
    fps = [brute_fingerprint(t) for t in texts]
    parent = list(range(len(fps)))
    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 3:
                old, new = parent[i], parent[j]
                parent = [min(old, new) if p in (old, new) else p for p in parent]
    assert {i: r["fp"] % (1 << 64) for i, r in got.items()} == dict(enumerate(fps))
    assert {i: r["component_id"] for i, r in got.items()} == dict(enumerate(parent))


def test_link_forest_connects_what_all_pairs_connect():
    rng = np.random.default_rng(2)
    seed = rng.integers(0, 1 << 63, 6, np.uint64)
    prints = np.unique(np.concatenate([seed[:, None] ^ (np.uint64(1) << rng.integers(0, 64, (6, 30)).astype(np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, (6, 30)).astype(np.uint64))]).ravel())
    a, b = near_dedup.link_forest(np.zeros(len(prints), np.int64), prints)
    assert (np.bitwise_count(prints[:, None] ^ prints[None, :]) <= 3).sum() > len(prints)

    def groups(pairs):
        p = list(range(len(prints)))
        for x, y in pairs:
            old, new = p[x], p[y]
            p = [min(old, new) if q in (old, new) else q for q in p]
        return p

    near = np.argwhere(np.bitwise_count(prints[:, None] ^ prints[None, :]) <= 3)
    assert groups(zip(a.tolist(), b.tolist(), strict=True)) == groups(near.tolist())


def test_drop_near_duplicates(spark, texts):
    df = docs(spark, texts)
    kept = near_dedup.drop_near_duplicates(df)
    assert kept.columns == df.columns
    assert kept.count() == len({r["component_id"] for r in near_dedup.near_groups(df).collect()})


def brute_repeats(rows, span, least, words):
    """For each text: marks of the bytes in repeated strings of ``span`` bytes, and in those or repeated passages."""
    data = [(t or "").encode() for t in rows]
    count, out, passages = collections.Counter(), [], []
    for t in data:
        count.update(t[p : p + span] for p in range(len(t) - span + 1))
        begins = [p for p in range(len(t)) if t[p : p + 1] not in (b" ", b"\n") and (p == 0 or t[p - 1 : p] in (b" ", b"\n"))]
        own = []
        for p in range(len(t)):
            if t[p : p + 1] not in (b" ", b"\n"):
                later = [q for q in begins if q > p]
                if len(later) >= words and least <= later[words - 1] + 1 - p < span:
                    own.append((p, later[words - 1] + 1))
        passages.append(own)
    places = collections.Counter(t[p : p + n] for n in {e - s for own in passages for s, e in own} for t in data for p in range(len(t) - n + 1))
    for t, own in zip(data, passages, strict=True):
        gone = bytearray(len(t))
        for p in range(len(t) - span + 1):
            if count[t[p : p + span]] > 1:
                gone[p : p + span] = b"\1" * span
        both = bytearray(gone)
        for s, e in own:
            if places[t[s:e]] > 1:
                both[s:e] = b"\1" * (e - s)
        out.append((gone, both))
    return data, out


@pytest.mark.parametrize(("limit", "batch"), [(20_000, 6000), (20_000, 20), (1, 6000)])
def test_suffix_dedup(spark, limit, batch):
    rng = random.Random(3)
    base = ["".join(rng.choice("abcdé \n") for _ in range(rng.randint(0, 300))) for _ in range(10)]
    rows = ["".join(rng.choice(base)[: rng.randint(5, 300)] if rng.random() < 0.6 else words_text(rng, 5) for _ in range(rng.randint(0, 6))) for _ in range(40)]
    rows += [None, "", "a" * 500, "ab" * 120, rows[0]]
    data, marks = brute_repeats(rows, 40, 24, 5)
    options = {"span": 40, "k": 8, "least": 24, "words": 5, "group_limit": limit, "batch_rows": batch}
    got = {r["doc_id"]: r for r in suffix_dedup.remove_repeats(docs(spark, rows), **options).collect()}
    assert sum(sum(both) > sum(gone) for gone, both in marks) > 5
    for i, (t, (gone, both)) in enumerate(zip(data, marks, strict=True)):
        left = bytes(b for b, g in zip(t, gone, strict=True) if not g)
        runs = sum(1 for p in range(len(t)) if gone[p] and not (p and gone[p - 1]))
        assert (got[i]["n_bytes"], got[i]["n_removed"], got[i]["n_spans"], got[i]["kept_sha256"], got[i]["n_repeated"]) == (len(t), sum(gone), runs, hashlib.sha256(left).hexdigest(), sum(both))


def test_suffix_dedup_null_and_repeated_ids(spark):
    rng = random.Random(6)
    long = words_text(rng, 200)
    got = suffix_dedup.remove_repeats(docs(spark, [long, long, words_text(rng, 200), long[:390]], [None, None, None, 3])).collect()
    assert sorted((r["doc_id"] is None, r["n_bytes"] == r["n_removed"], r["n_removed"] > 0) for r in got) == [(False, False, False), (True, False, False), (True, True, True), (True, True, True)]


def test_column_rounds_hold_many_contexts():
    """More contexts than a batch of the query holds, in a few groups: neighbours' common prefixes against sorted strings."""
    rng = np.random.default_rng(1)
    n, width = 9000, 12
    symbols = rng.integers(97, 99, (width, n)).astype(np.uint16)
    group = np.sort(rng.integers(0, 3, n))
    for column, order, longest in suffix_dedup.common_prefixes(group, symbols):
        tails = [(int(group[i]), symbols[column:, i].tobytes()) for i in range(n)]
        assert sorted(range(n), key=lambda i: tails[i]) == order.tolist() or [tails[i] for i in order] == sorted(tails)
        times = collections.Counter(tails)
        assert all((times[tails[i]] > 1) == (m == width - column) for i, m in zip(order.tolist(), longest.tolist(), strict=True))


def test_packing_round_trip(spark, texts):
    odd = ["it's we'll X'S 12³½", "a\x00b\x1cc\x85d\xa0e", "ΑΣ İstanbul", "<|endoftext|> x", "中文字"]
    all_texts = [*texts, *odd]
    pieces = packing.pack(docs(spark, all_texts), context=64, with_tokens=True).collect()
    reference = packing.encoder(packing.vocabulary_path(packing.VOCABULARY)).tokenizer
    assert len({p["sequence_id"] for p in pieces}) == len(pieces) and all(p["offset"] == 0 for p in pieces)
    for i, t in enumerate(all_texts):
        ids = [*reference.encode(t or "", add_special_tokens=False).ids, 1]
        own = sorted((p for p in pieces if p["doc_id"] == i), key=lambda p: p["start"])
        assert [x for p in own for x in p["tokens"]] == ids
        assert all(p["length"] & (p["length"] - 1) == 0 and p["length"] <= 64 for p in own)
        assert all(p["ids_crc32"] == zlib.crc32(np.array(p["tokens"], "<u4").tobytes()) for p in own)


def test_token_counts(spark, texts):
    answers = token_counts.suffix_answers(token_counts.length_histogram(docs(spark, texts)))
    enc = token_counts.encoding(packing.vocabulary_path(token_counts.VOCABULARY))
    sizes = [len(enc.encode_ordinary(t or "")) for t in texts]
    for r in answers.filter("lang = '*'").collect():
        n = r["n_tokens"]
        assert (r["docs_from"], r["tokens_from"], r["truncated_total"]) == (sum(s >= n for s in sizes), sum(s for s in sizes if s >= n), sum(min(s, n) for s in sizes))
    assert {r["tokens"] for r in token_counts.truncated_total(answers, 37).collect()} == {sum(min(s, 37) for s in sizes)}
    q = token_counts.quantiles(answers, [0.5]).filter("lang = '*'").first()["n_tokens"]
    assert sum(s <= q for s in sizes) * 2 >= len(sizes)


def brute_contamination(texts, items):
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if c.isascii() else c for c in t or ""))
    windows = collections.defaultdict(set)
    for i, t in items:
        ws = split(t)
        n = min(13, len(ws))
        for s in range(len(ws) - n + 1) if n else ():
            windows[tuple(ws[s : s + n])].add(i)
    out = {}
    for d, t in enumerate(texts):
        ws, hit, found = split(t), set(), set()
        for w, ids in windows.items():
            for s in range(len(ws) - len(w) + 1):
                if tuple(ws[s : s + len(w)]) == w:
                    hit |= set(range(s, s + len(w)))
                    found |= ids
        out[d] = (len(ws), len(hit), found, len(hit) > 0 and 20 * len(hit) >= len(ws))
    return out


def test_decontamination(spark):
    rng = random.Random(8)
    items = [(i, words_text(rng, n)) for i, n in enumerate([1, 3, 5, 9, 12, 13, 14, 30, 40, 0])] + [(50, None), (5, "Same AS before"), (51, "ähnlich")]
    texts = [words_text(rng, 50) + " " + (t or "") + " " + words_text(rng, rng.choice([0, 3, 400])) for _, t in items] + [None, "", items[8][1].upper(), "a " * 30]
    got = decontamination.contamination(docs(spark, texts), spark.createDataFrame(items, "item_id long, text string")).collect()
    want = brute_contamination(texts, items)
    assert {r["doc_id"]: (r["n_words"], r["n_hit"], set(r["item_ids"]), r["contaminated"]) for r in got} == want
    kept = decontamination.drop_contaminated(docs(spark, texts), spark.createDataFrame(items, "item_id long, text string"))
    assert {r["doc_id"] for r in kept.collect()} == {i for i, w in want.items() if not w[3]}
    none = decontamination.contamination(docs(spark, texts), spark.createDataFrame([], "item_id long, text string"))
    assert none.filter("n_hit > 0").isEmpty()


def test_near_drop_leaves_one_of_a_group(spark):
    rng = random.Random(12)
    body = [words_text(rng, 200) for _ in range(4)]
    texts = [body[0]] * 3 + [body[1]] * 2 + [body[2], body[2] + " ", body[3]]
    ids = [None, None, 4, None, None, 7, 7, None]
    left = near_dedup.drop_near_duplicates(docs(spark, texts, ids)).collect()
    assert sorted((r["doc_id"] or -1, r["text"].strip()) for r in left) == sorted([(4, body[0]), (-1, body[1]), (7, body[2]), (-1, body[3])])


def test_line_dedup(spark):
    rng = random.Random(6)
    lines = [words_text(rng, 5) for _ in range(30)]
    shared = "\n".join(lines[:20])
    texts = [shared, "intro\n" + shared, shared + "\noutro", None, "", "one line", shared]
    got = {r["doc_id"]: r for r in line_dedup.dedup_lines(docs(spark, texts)).collect()}
    assert got[0]["kept"] == shared and got[3]["n_lines"] == 1
    assert got[6]["n_chunks_removed"] >= 3 and got[1]["n_lines_kept"] <= 12 and got[2]["n_lines_kept"] <= 12
    assert all(got[i]["kept"] == (texts[i] or "") for i in (3, 4, 5))


def test_line_runs_go_in_any_surroundings(spark):
    rng = random.Random(9)
    runs = [[words_text(rng, 12) for _ in range(n)] for n in (2, 3, 4, 5, 6)] + [[words_text(rng, 60)]]
    own = lambda n: [words_text(rng, 9) for _ in range(n)]
    texts, planted, lone = [], 0, words_text(rng, 9)
    for run in runs:
        texts.append("\n".join(own(3) + run + own(2)))
    for before, after in ((0, 1), (1, 0), (2, 5), (4, 3)):
        for run in runs:
            texts.append("\n".join(own(before) + run + [lone] * (after == 5) + own(after)))
            planted += len(run)
    texts += [None, "", "a\na\na", "x\n\n\ny", "x\n\n\nz"]
    rows = line_dedup.drop_runs(docs(spark, texts)).collect()
    got = {r["doc_id"]: r for r in rows}
    seen, removed, left = set(), 0, {}
    for i, text in enumerate(texts):
        lines = (text or "").split("\n")
        gone = set()
        for at in range(len(lines)):
            for n in (1, 2):
                unit = tuple(lines[at : at + n])
                if len(unit) == n and (n == 2 or len(unit[0].split()) > 50):
                    if unit in seen:
                        gone.update(range(at, at + n))
                    seen.add(unit)
        left[i] = "\n".join(x for k, x in enumerate(lines) if k not in gone)
        removed += len(gone) if i < len(runs) * 5 else 0
        assert got[i]["kept"] == left[i] and got[i]["n_lines_removed"] == len(gone)
    assert removed == planted and len(rows) == len(texts)
    assert {x for t in texts for x in (t or "").split("\n")} == {x for t in left.values() for x in t.split("\n")}  # no line is lost altogether
    short = {r["doc_id"]: r for r in line_dedup.dedup_lines(docs(spark, texts)).collect()}
    assert sum(r["n_lines"] - r["n_lines_kept"] for i, r in short.items() if i < len(runs) * 5) < planted  # boundaries that depend on the surroundings miss some



def luhn(d):
    return sum((2 * int(c) - 9 if int(c) > 4 else 2 * int(c)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0


def brute_spans(t):
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
    for kind, pattern, low, high in ((2, r"[0-9]([\x20-]?[0-9])+", 12, 19), (3, r"\+[0-9][\x20().0-9-]+[0-9]", 9, 15)):
        for m in re.finditer(pattern, t):
            d = re.sub("[^0-9]", "", m[0])
            if low <= len(d) <= high and (kind == 3 or luhn(d)):
                out.append((m.start(), kind, m.end()))
    return sorted(out)


def test_pii(spark):
    texts = ["a@b.c_d@e.f g@h", "x@y.z@q.w.", "😀 a.b+c@d-e.co 1.2.3.4.5 001.2.3.256 255.255.255.255", "4111 1111 1111 1111 and 4111-1111-1111-1112 +1 (407) 555-7710.", "+1 2 3 4 5 6 7 8 9 0", "1" * 30000, " ".join(["12"] * 3000), "a" * 20000, None, ""]
    df = docs(spark, texts)
    models = pii.fit(df)
    got = {r["doc_id"]: [tuple(s) for s in r["base"]] for r in pii.find_spans(df, models).collect()}
    assert got == {i: brute_spans(t or "") for i, t in enumerate(texts)}
    clean = {r["doc_id"]: r["text"] for r in pii.redact(df, {}).collect()}
    assert clean[3].startswith("[card] and 4111-1111-1111-1112 [phone].")


def test_pii_adds_spans_that_no_base_pattern_finds(spark):
    """Numbers without check digit beside other personal data, and secrets without a telling word: found by the trees, and only by them."""
    rng = random.Random(2)
    secret = lambda: "".join(rng.choice("0123456789abcdef") for _ in range(40))
    texts = [f"{words_text(rng, 30)} +1 ({rng.randint(100, 999)}) 555-{rng.randint(1000, 9999)} {words_text(rng, 3)} 4111111111111{rng.randint(100, 999)} {words_text(rng, 9)}" for _ in range(80)]
    texts += [f'{words_text(rng, 20)} token = "{secret()}" {words_text(rng, 9)}' for _ in range(80)]
    texts += [f"{words_text(rng, 20)} item-{rng.randint(10, 99)}-in-a-long-dashed-name of 1999/2000/2001 {words_text(rng, 9)}" for _ in range(80)]
    asked = [f'{words_text(rng, 20)} wrote "{secret()}" down', f"{words_text(rng, 20)} 5500000000000004 or 5500000000000006 {words_text(rng, 5)}"]
    df = docs(spark, texts + asked)
    got = {r["doc_id"]: r for r in pii.find_spans(df, pii.fit(df.filter("doc_id < 240"))).collect()}
    alone = {r["doc_id"]: r for r in pii.find_spans(df, {}).collect()}
    assert [(s["kind"], s["end"] - s["start"]) for s in got[240]["added"]] == [(4, 40)] and not got[240]["base"]
    assert [(s["kind"], s["end"] - s["start"]) for s in got[241]["added"]] == [(2, 16)] and len(got[241]["base"]) == 1
    assert sum(len(got[i]["added"]) for i in range(80, 160)) == 80 and not any(got[i]["added"] for i in range(160, 240))
    assert all(alone[i]["base"] == got[i]["base"] and not alone[i]["added"] for i in got)


def test_toxicity_learns_and_handles_odd_rows(spark):
    rng = random.Random(1)
    texts = [words_text(rng, 30) + (" vilest " if i % 4 == 0 else " ") + words_text(rng, 30) for i in range(240)] + [None, ""]
    df = docs(spark, texts)
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(200)] + [(None, 1), (201, None)], "doc_id long, toxic int")
    model = toxicity.fit(df, labels)
    score = {r["doc_id"]: r["score"] for r in toxicity.scored(df.select("doc_id", "text"), model).collect()}
    assert all((score[i] >= 0.3) == (i % 4 == 0) for i in range(200, 240)) and all(0 <= s <= 1 for s in score.values())
    kept = toxicity.drop_toxic(df, labels)
    assert kept.columns == df.columns and kept.filter("doc_id % 4 = 0 and doc_id < 240").isEmpty() and kept.count() >= 180
    nothing = toxicity.fit(df, labels.limit(0))
    assert toxicity.scored(df, nothing).filter("score > 0.01").isEmpty()


def test_toxicity_training_stays_finite():
    rng = np.random.default_rng(0)
    data = [rng.integers(0, toxicity.BUCKETS**2, 200) for _ in range(300)]
    y = np.array([i % 2 for i in range(300)])
    model = toxicity.train(data, y)
    assert np.isfinite(model.logits_of(data)).all()


def test_language_model(spark, texts):
    df = docs(spark, texts)
    train = df.filter("doc_id % 3 <> 0")
    got = {r["doc_id"]: r for r in language_model.lm_scores(df, train).collect()}
    count = collections.Counter()
    for i, t in enumerate(texts):
        if i % 3:
            count.update(language_model.tokens(t))
    n, v = sum(count.values()), len(count)
    for i, t in enumerate(texts):
        ws = language_model.tokens(t)
        assert abs(got[i]["base_score"] - sum(np.log10((count[w] + 1) / (n + v + 1)) for w in ws)) < 1e-6
        assert (got[i]["n_tokens"], got[i]["n_known"], got[i]["train_tokens"]) == (len(ws), sum(count[w] > 0 for w in ws), n)
        assert np.isfinite(got[i]["score"]) and got[i]["score"] < 0
    empty = language_model.lm_scores(df, df.limit(0)).collect()
    assert all(r["train_tokens"] == 0 and r["base_score"] == 0 for r in empty)


def test_language_model_is_normalised():
    counts = np.array([5.0, 3.0, 2.0, 1.0])
    m = language_model.Bilinear.fresh(counts)
    z = m.normaliser()
    for a in range(5):
        for b in range(5):
            logits = (m.one[a] + m.two[b]) @ m.out.T + m.bias
            assert abs(np.exp(logits - z[a, b]).sum() - 1) < 1e-4


def test_rare_words_join(spark, texts, monkeypatch):
    monkeypatch.setattr(language_model, "FREQUENT", 5)
    df = docs(spark, texts)
    few = {r["doc_id"]: (r["n_known"], round(r["base_score"], 6)) for r in language_model.lm_scores(df, df).collect()}
    monkeypatch.setattr(language_model, "FREQUENT", 150_000)
    assert few == {r["doc_id"]: (r["n_known"], round(r["base_score"], 6)) for r in language_model.lm_scores(df, df).collect()}


def test_empty_tables(spark):
    none = docs(spark, ["x"]).limit(0)
    for out in (packing.pack(none), near_dedup.near_groups(none), suffix_dedup.remove_repeats(none), line_dedup.dedup_lines(none), token_counts.suffix_answers(token_counts.length_histogram(none)), pii.find_spans(none, pii.fit(none)), language_model.lm_scores(none, none)):
        assert out.count() == 0


def test_stages_keep_columns_that_look_like_work_columns(spark):
    names = ["_d", "_l", "_n", "_digest", "_stay", "_h", "_hash", "_id", "_doc", "_doc_id", "_text_hash", "digest", "fp", "score", "row", "row_id", "a.b", "tick`s", "text_hash", "contaminated", "predicted", "lang", "toxic", "back", "limit"]
    rng = random.Random(5)
    texts = [words_text(rng, 40) for _ in range(6)]
    rows = [(i, texts[i % 6] if i < 9 else None, *[f"{n}{i}" for n in names]) for i in range(11)]
    schema = "doc_id long, text string, " + ", ".join(f"`{n.replace('`', '``')}` string" for n in names)
    df = spark.createDataFrame(rows, schema)
    items = spark.createDataFrame([(1, texts[5])], "item_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(6)], "doc_id long, toxic int")
    kept = {
        "exact": (exact_dedup.drop_exact_duplicates(df), {0, 1, 2, 3, 4, 5, 9}),
        "near": (near_dedup.drop_near_duplicates(df), {0, 1, 2, 3, 4, 5, 9}),
        "clean": (decontamination.drop_contaminated(df, items), {0, 1, 2, 3, 4, 6, 7, 8, 9, 10}),
        "toxic": (toxicity.drop_toxic(df, labels), None),
    }
    for out, ids in kept.values():
        assert out.columns == df.columns
        found = {r["doc_id"]: tuple(r) for r in out.collect()}
        assert (ids is None or set(found) == ids) and all(found[i] == rows[i] for i in found)
    assert packing.pack(df).agg(F.countDistinct("doc_id")).first()[0] == 11


def test_every_frequent_digest_is_a_candidate(spark):
    rows = [(bytes([i % 7 if i < 700 else i % 251]),) for i in range(2000)]
    got = {bytes(r[0]) for r in exact_dedup.frequent_candidates(spark.createDataFrame(rows, "digest binary").repartition(9), 20).collect()}
    count = collections.Counter(r[0] for r in rows)
    assert {k for k, n in count.items() if n > 2 * 2000 / 21} <= got and len(got) <= 20


def test_pipeline_stages(spark):
    import corpus_pipeline

    folder = "/root/testdata/sf0.001"
    df, seen = spark.read.parquet(f"{folder}/documents.parquet"), []
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, df, folder)
        seen.append((name, df.count(), out.count()))
        if name != "packing":
            assert out.columns == df.columns
            df = spark.createDataFrame(out.toPandas(), out.schema)
        else:
            assert out.agg(F.countDistinct("doc_id")).first()[0] == df.count()
    assert [n for n, _, _ in seen][0] == "toxicity" and len(seen) == 5
