r"""Personal data: generators of candidate spans, boosted trees over their format and context, calibrated thresholds.

Strict patterns (e-mail addresses, IP addresses, payment cards with their check digit, international phone numbers) give
the base spans, which always stay. Loose generators of high recall propose further, overlapping spans: any run of digits
and separators, any address-like word, any long word of letters and digits. Each candidate has a few small discrete features of its
format and its surroundings, so the training set of all documents is one table of counts, of bounded size, by feature values.

Labels come from evidence that the features don't hold. A run of digits is evidence of a card or phone number if it touches a base span of
that kind, or if it has the digits of one and a base span of any kind lies within ``NEAR`` characters: personal data come in company. An
address-like word is one if a strict address touches it. A long word is a secret if a word like token or password and a colon or
equals sign stand before it. So trees for each kind, boosted on the documents outside the calibration fold, learn what such
spans look like: digits without check digit or plus sign, and secrets without the telling word, are found by format and place. The
threshold of a kind is the lowest with the asked precision in the calibration fold (hash of the text); candidates above it that touch no base span are
added, as the likeliest kind; of two that overlap the longer is added, of equal ones the first.

DataFrame functions only; the trees become expressions. Positions are code points, ends exclusive.
Defined results: null text is empty and has no span; ties in start go by kind as listed; repeated rows are worked
each; without evidence in the table nothing is learnt and nothing added; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import let, prefix_sums, table

KINDS = ("email", "ip", "card", "phone")
#: Kinds a span can be added as: those of the base and secrets, which have no strict pattern.
ADDED = (*KINDS, "secret")
#: The contract's patterns. Possessive loops keep long runs linear and off the stack; a start inside a run can't match if the run's start
#: doesn't, but for the place where the last match ended (\G).
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}"
CARD = r"[0-9](?:[\x20-]?+[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
LOOSE_DIGITS = r"(?<![0-9])[+(]{0,2}+[0-9](?:[\x20().\-/]{0,2}+[0-9]){6,}+"
LOOSE_ADDRESS = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++(?:\x20?[\[(]at[\])]\x20?|@)[A-Za-z0-9-]++(?:(?:\x20?[\[(]dot[\])]\x20?|\.)[A-Za-z0-9-]++)*+"
LOOSE_SECRET = r"(?<![A-Za-z0-9_+/-])(?=[A-Za-z_+/-]*+[0-9])(?=[0-9_+/-]*+[A-Za-z])[A-Za-z0-9_+/-]{16,}+"
TELLING = r"(?:token|secret|passw|pwd|key|auth|bearer|credential)[a-z_ -]{0,12}[\"' ]{0,2}[:=][\"' ]{0,3}$"
CONTEXT = 24
NEAR = 160
#: One text of so many calibrates the thresholds, all others train the trees.
FOLDS = 5
#: Words before a candidate, by what they speak of.
HINTS = ("tel|phone|fon|call|mobil|fax|whatsapp", "card|visa|kredit|tarjeta|carte|iban", r"\bip\b|host|addr|server|mail|correo|courriel")
FEATURES = ("group", "digits", "dots", "marks", "longest", "left", "right", "hint", "length", "mix", "turns")
_FIELDS = (*FEATURES, "n", "told")
ROUNDS, RATE, PRECISION = 20, 0.4, 0.9
_SPAN = "array<struct<start:bigint,end:bigint,body:string>>"


def matches(text: Column, pattern: str) -> Column:
    """Leftmost non-overlapping matches with their places: what stands between them, and they, in turns."""
    p = F.lit(pattern)

    def place(found: Column) -> Column:
        def between(gaps: Column) -> Column:
            steps = F.transform(found, lambda m, i: (F.length(F.get(gaps, i)) + F.when(i > 0, F.length(F.get(found, i - 1))).otherwise(F.lit(0))).cast("long"))
            return let(
                steps,
                lambda st: let(
                    prefix_sums(st),
                    lambda before: F.transform(found, lambda m, i: F.struct((F.get(before, i) + F.get(st, i)).alias("start"), (F.get(before, i) + F.get(st, i) + F.length(m)).alias("end"), m.alias("body"))),
                ),
            )

        return F.when(F.size(found) > 0, let(F.split(text, pattern, -1), between)).otherwise(F.array().cast(_SPAN))

    return let(F.regexp_extract_all(text, p, F.lit(0)), place)


def digits_of(body: Column) -> Column:
    return F.regexp_replace(body, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Check digit of a payment card number."""

    def value(i: Column) -> Column:
        d = F.substring(digits, F.length(digits) - i, F.lit(1)).cast("int")
        return F.when(i % 2 == 0, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))

    return F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), lambda s, i: s + value(i)) % 10 == 0


def _strict(text: Column) -> list[Column]:
    some_digit = text.rlike("[0-9]")
    empty = F.array().cast(_SPAN)
    octet = r"^0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])$"
    email = F.when(F.contains(text, F.lit("@")), matches(text, EMAIL)).otherwise(empty)
    ip = F.when(some_digit & F.contains(text, F.lit(".")), F.filter(matches(text, IP), lambda m: F.forall(F.split(m["body"], r"\."), lambda x: x.rlike(octet)))).otherwise(empty)
    card = F.when(some_digit, F.filter(matches(text, CARD), lambda m: let(digits_of(m["body"]), lambda d: F.length(d).between(12, 19) & luhn(d)))).otherwise(empty)
    phone = F.when(F.contains(text, F.lit("+")), F.filter(matches(text, PHONE), lambda m: F.length(digits_of(m["body"])).between(9, 15))).otherwise(empty)
    return [email, ip, card, phone]


def base_spans(text: Column) -> Column:
    """array<struct<start, kind, end>> in the order of start, then kind (a number into KINDS)."""

    def tag(k: int):  # a lambda's default argument would count as the index that transform() offers
        return lambda m: F.struct(m["start"].alias("start"), F.lit(k).alias("kind"), m["end"].alias("end"))

    tagged = [F.transform(spans, tag(k)) for k, spans in enumerate(_strict(text))]
    return F.array_sort(F.concat(*tagged))


def _side(c: Column) -> Column:
    return F.when((c == "") | c.rlike(r"^\s$"), 0).when(c.rlike(r"^\p{L}$"), 1).otherwise(2)


def candidates(text: Column) -> Column:
    """array<struct<start, end, group, digits, ...>> of the loose generators, with their features."""

    def described(m: Column, group: int) -> Column:
        body = m["body"]
        before = F.lower(F.substring(text, F.greatest(m["start"] - CONTEXT, F.lit(0)).cast("int") + 1, F.least(m["start"], F.lit(CONTEXT)).cast("int")))
        n = F.length(digits_of(body))
        longest = F.array_max(F.transform(F.regexp_extract_all(body, F.lit("[0-9]+"), F.lit(0)), lambda x: F.length(x)))
        longest = F.coalesce(longest, F.lit(0))
        hint = F.lit(0)
        for number, words in reversed(list(enumerate(HINTS, 1))):
            hint = F.when(before.rlike(words), number).otherwise(hint)
        size = F.length(body)
        secret = F.lit(group == 2)
        mix = F.when(body.rlike("^[0-9a-f]+$") | body.rlike("^[0-9A-F]+$"), 0).when(body.rlike("^[0-9a-z]+$") | body.rlike("^[0-9A-Z]+$"), 1).when(body.rlike("^[0-9a-zA-Z]+$"), 2).otherwise(3)
        turns = F.regexp_count(body, F.lit("[0-9][^0-9]")) * 20 / size
        values = {
            "group": F.lit(group),
            "digits": F.when(n <= 8, 0).when(n <= 10, 1).when(n <= 12, 2).when(n <= 15, 3).when(n == 16, 4).otherwise(5),
            "dots": F.least(F.length(F.regexp_replace(body, r"[^.]", "")), F.lit(4)),
            "marks": F.least(F.length(F.regexp_replace(body, r"[^\x20()\-/]", "")), F.lit(5)),
            "longest": F.when(longest <= 3, 0).when(longest == 4, 1).when(longest <= 11, 2).otherwise(3),
            "left": _side(F.substring(text, m["start"].cast("int"), F.when(m["start"] > 0, 1).otherwise(0))),
            "right": _side(F.substring(text, m["end"].cast("int") + 1, F.lit(1))),
            "hint": hint,
            "length": F.when(secret, F.least(F.floor(size / 8), F.lit(8))).otherwise(0),
            "mix": F.when(secret, mix).otherwise(0),
            "turns": F.when(secret, F.floor(turns)).otherwise(0),
            "n": n,
            "told": F.when(secret & before.rlike(TELLING), 1).otherwise(0),
        }
        return F.struct(m["start"].alias("start"), m["end"].alias("end"), *[values[f].cast("int").alias(f) for f in _FIELDS])

    kind = "array<struct<start:bigint,end:bigint," + ",".join(f"{f}:int" for f in _FIELDS) + ">>"
    empty = F.array().cast(kind)

    def found(group: int, pattern: str) -> Column:  # a lambda's default argument would count as the index that transform() offers
        return F.transform(matches(text, pattern), lambda m: described(m, group)).cast(kind)

    digits = F.when(text.rlike("[0-9]{2}"), found(0, LOOSE_DIGITS)).otherwise(empty)
    address = F.when(F.contains(text, F.lit("@")) | text.rlike(r"[\[(]at[\])]"), found(1, LOOSE_ADDRESS)).otherwise(empty)
    secret = F.when(text.rlike("[0-9]") & text.rlike("[A-Za-z0-9_+/-]{16}"), found(2, LOOSE_SECRET)).otherwise(empty)
    return F.concat(digits, address, secret)


def touches(c: Column, b: Column) -> Column:
    return (b["start"] < c["end"]) & (c["start"] < b["end"])


def of_kind(k: int):
    return lambda s: s["kind"] == k


def evidence(c: Column, base: Column) -> list[Column]:
    """For each kind of ADDED, whether the candidate counts as one of it."""

    def near(b: Column) -> Column:
        return (b["start"] - c["end"] < NEAR) & (c["start"] - b["end"] < NEAR)

    touched = [F.exists(F.filter(base, of_kind(k)), lambda b: touches(c, b)) for k in range(len(KINDS))]
    company = F.exists(base, near) & (c["group"] == 0) & ~F.exists(base, lambda b: touches(c, b))
    alike = {"card": c["n"].between(12, 19) & (c["marks"] + c["dots"] < 4), "phone": c["n"].between(9, 11)}
    return [t | (company & alike[k]) if k in alike else t for k, t in zip(KINDS, touched, strict=True)] + [(c["told"] == 1) & (c["group"] == 2)]


def training_table(docs: DataFrame) -> list:
    """Counts by fold and feature values over all documents: as many rows as the features have combinations, at most."""
    text = F.coalesce("text", F.lit(""))

    def labelled(base: Column) -> Column:
        return F.transform(candidates(text), lambda c: F.struct(*[c[f].alias(f) for f in FEATURES], *[e.alias(kind) for kind, e in zip(ADDED, evidence(c, base), strict=True)]))

    rows = docs.select((F.pmod(F.xxhash64(text), F.lit(FOLDS)) == 0).alias("held"), F.explode_outer(let(base_spans(text), labelled)).alias("c")).filter("c is not null").select("held", "c.*")
    return rows.groupBy("held", *FEATURES).agg(F.count(F.lit(1)).alias("count"), *[F.sum(F.col(k).cast("long")).alias(k) for k in ADDED]).orderBy("held", *FEATURES).collect()


@dataclass
class Trees:
    start: float
    trees: list[tuple]  # (feature, limit, left, right), a leaf is a number
    threshold: float

    def value(self, of) -> Column:
        """Score as an expression; of: feature -> Column."""

        def walk(node) -> Column:
            if not isinstance(node, tuple):
                return F.lit(float(node))
            feature, limit, left, right = node
            return F.when(of(feature) <= limit, walk(left)).otherwise(walk(right))

        total = F.lit(self.start)
        for tree in self.trees:
            total = total + walk(tree)
        return 1 / (1 + F.exp(-total))


def boost(x: np.ndarray, held: np.ndarray, counts: np.ndarray, positives: np.ndarray, rounds: int = ROUNDS, rate: float = RATE, precision: float = PRECISION) -> Trees:
    """Newton boosting of trees of depth 2 on a table of counts, calibrated on its rows that are held out."""
    n, positive = np.where(held, 0, counts), np.where(held, 0, positives)
    share = (positive.sum() + 0.5) / (n.sum() + 1)
    start = float(np.log(share / (1 - share)))
    margin = np.full(len(n), start)
    trees: list[tuple] = []

    def grow(rows: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int):
        gain = lambda m: g[m].sum() ** 2 / (h[m].sum() + 1.0)
        best = (1e-9, None)
        if depth:
            for f in range(x.shape[1]):
                for limit in np.unique(x[rows, f])[:-1]:
                    low = rows & (x[:, f] <= limit)
                    better = gain(low) + gain(rows & ~low) - gain(rows)
                    if better > best[0]:
                        best = (better, (f, int(limit), low))
        if best[1] is None:
            return float(-rate * g[rows].sum() / (h[rows].sum() + 1.0))
        f, limit, low = best[1]
        return (FEATURES[f], limit, grow(low, g, h, depth - 1), grow(rows & ~low, g, h, depth - 1))

    def apply(node) -> np.ndarray:
        if not isinstance(node, tuple):
            return np.full(len(n), node)
        return np.where(x[:, FEATURES.index(node[0])] <= node[1], apply(node[2]), apply(node[3]))

    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        tree = grow(np.ones(len(n), bool), p * n - positive, p * (1 - p) * n, 2)
        margin += apply(tree)
        if not isinstance(tree, tuple):
            tree = (FEATURES[0], 0, tree, tree)
        trees.append(tree)
    p = 1 / (1 + np.exp(-margin))
    order = np.argsort(-p, kind="stable")
    hits, all_held = np.cumsum(np.where(held, positives, 0)[order]), np.cumsum(np.where(held, counts, 0)[order])
    last = np.append(p[order][1:] != p[order][:-1], True)  # rows of one score stand or fall together
    good = np.flatnonzero(last & (hits > 0) & (hits >= precision * all_held) & (p[order] >= 0.5))
    return Trees(start, trees, float(p[order][good[-1]]) - 1e-9 if len(good) else 2.0)


def fit(docs: DataFrame, **options) -> dict[int, Trees]:
    rows = training_table(docs)
    if not rows:
        return {}
    x = np.array([[r[f] for f in FEATURES] for r in rows])
    held, counts = np.array([r["held"] for r in rows]), np.array([r["count"] for r in rows], float)
    found = {}
    for k, kind in enumerate(ADDED):
        positives = np.array([r[kind] for r in rows], float)
        if positives[~held].sum():
            model = boost(x, held, counts, positives, **options)
            if model.threshold <= 1:
                found[k] = model
    return found


def find_spans(docs: DataFrame, models: dict[int, Trees], *keep: str) -> DataFrame:
    """doc_id (or the columns of keep) with base and added: arrays of struct<start, kind, end>."""
    text = F.coalesce("text", F.lit(""))

    def added(base: Column) -> Column:
        if not models:
            return F.array().cast("array<struct<start:bigint,kind:int,end:bigint>>")

        def judged(c: Column) -> Column:
            values = [(k, m.value(lambda f: c[f]) - m.threshold) for k, m in models.items()]
            top = F.greatest(*[v for _, v in values], F.lit(-9.0))
            kind = F.lit(None).cast("int")
            for k, v in values:
                kind = F.when((v >= 0) & (v == top), k).otherwise(kind)
            return F.struct(c["start"].alias("start"), kind.alias("kind"), c["end"].alias("end"))

        free = F.filter(candidates(text), lambda c: ~F.exists(base, lambda b: touches(c, b)))
        chosen = F.filter(F.transform(free, judged), lambda s: s["kind"].isNotNull())

        def beats(o: Column, s: Column) -> Column:
            more = (o["end"] - o["start"]) - (s["end"] - s["start"])
            return touches(o, s) & ((more > 0) | ((more == 0) & ((o["start"] < s["start"]) | ((o["start"] == s["start"]) & (o["kind"] < s["kind"])))))

        return let(chosen, lambda all_: F.array_distinct(F.filter(all_, lambda s: ~F.exists(all_, lambda o: beats(o, s)))))

    both = let(base_spans(text), lambda base: F.struct(base.alias("base"), added(base).alias("added")))
    keep = keep or ("doc_id",)
    return docs.select(*keep, both.alias("x")).select(*keep, "x.base", "x.added")


def redact(docs: DataFrame, models: dict[int, Trees]) -> DataFrame:
    """(doc_id, text): every span replaced by its kind in brackets."""
    text = F.coalesce("text", F.lit(""))
    keyed = find_spans(docs.select("doc_id", text.alias("text")), models, "doc_id", "text")
    names = F.array(*[F.lit(f"[{k}]") for k in ADDED])

    def cut_out(spans: Column) -> Column:
        step = F.aggregate(
            spans,
            F.struct(F.lit("").alias("out"), F.lit(0).cast("long").alias("at")),
            lambda s, m: F.when(
                m["start"] >= s["at"],
                F.struct(F.concat(s["out"], F.substring(F.col("text"), s["at"].cast("int") + 1, (m["start"] - s["at"]).cast("int")), F.get(names, m["kind"])).alias("out"), m["end"].alias("at")),
            ).otherwise(F.struct(s["out"].alias("out"), F.greatest(s["at"], m["end"]).alias("at"))),
        )
        return let(step, lambda s: F.concat(s["out"], F.substring(F.col("text"), s["at"].cast("int") + 1, F.lit(2147483647))))

    return keyed.select("doc_id", cut_out(F.array_sort(F.concat("base", "added"))).alias("text"))


def listed(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in ADDED])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    found = find_spans(docs, fit(docs))
    counts = [F.size(F.filter("base", of_kind(k))).cast("long").alias(f"n_{kind}") for k, kind in enumerate(KINDS)]
    both = F.array_sort(F.concat("base", "added"))
    more = [F.size(F.filter("added", of_kind(len(KINDS)))).cast("long").alias("n_secret"), F.size(both).cast("long").alias("n_spans")]
    return found.select("doc_id", *counts, F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(both).alias("spans"), *more)
