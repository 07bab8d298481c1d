"""Personal data by weak supervision.

Exact patterns give the base spans. A wider net adds candidates; four labelers vote on every span or abstain: its form, a gazetteer, the words before it, its make-up. Expectation-maximisation over
counted vote patterns estimates how reliable each labeler is for each kind, and a logistic classifier trained on the posteriors decides which candidates become spans. Base spans always stay.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import brought_back, durable, set_aside, text_of

KINDS = ("email", "ip", "card", "phone", "secret")

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"(?<![0-9])[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        x = ord(c) - 48
        if i % 2:
            x = 2 * x - 9 if x > 4 else 2 * x
        total += x
    return total % 10 == 0


def _emails(t: str) -> list[tuple[int, int]]:
    out, free, at = [], 0, t.find("@")
    while at >= 0:
        s = at
        while s > free and t[s - 1] in _LOCAL:
            s -= 1
        m = _DOMAIN.match(t, at + 1) if s < at else None
        if m:
            out.append((s, m.end()))
            free = m.end()
        at = t.find("@", max(at + 1, free))
    return out


def _ips(t: str) -> list[tuple[int, int]]:
    return [m.span() for m in _IP.finditer(t) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.group().split("."))]


def _digits(s: str) -> str:
    return "".join([c for c in s if "0" <= c <= "9"])


def _cards(t: str) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
    """(base spans, runs of the right length that fail the check sum)."""
    good, fail = [], []
    for m in _CARD.finditer(t):
        if m.end() - m.start() >= 13:
            d = _digits(m.group())
            if 13 <= len(d) <= 19:
                (good if luhn(d) else fail).append(m.span())
    return good, fail


def _phones(t: str) -> list[tuple[int, int]]:
    if "+" not in t:
        return []
    return [m.span() for m in _PHONE.finditer(t) if 9 <= len(_digits(m.group())) <= 15]


def base_spans(t: str) -> list[tuple[int, int, int]]:
    """(kind, start, end), by kind and then start."""
    cards, _ = _cards(t)
    return [(k, s, e) for k, spans in enumerate((_emails(t), _ips(t), cards, _phones(t))) for s, e in spans]


_SECRET = re.compile(r"(?i:password|passwd|pwd|token|secret|api[_-]?key)[ \t]{0,3}[=:][ \t]{0,3}[\"']?([A-Za-z0-9_+/-]{8,200})")
_MASKED = re.compile(r"([A-Za-z0-9._%+-]{1,64})(?: ?\((?i:at)\) ?| ?\[(?i:at)\] ?)([A-Za-z0-9-]{1,63})(?: ?\((?i:dot)\) ?| ?\[(?i:dot)\] ?|\.)([A-Za-z]{2,24})(?![A-Za-z])")
_LOCALPHONE = re.compile(r"(?<![0-9A-Za-z+.(-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9A-Za-z-])")
_MARK = re.compile(r"[\[(](?i:at)[\])]")

#: Gazetteers, fixed values: endings of domains, first digits of card numbers, words that name a secret, words that speak for or against a span before it.
ENDINGS = frozenset("com org net edu gov info io co uk de fr es it nl eu ch at pl ru jp cn br us ca au".split())
CARD_STARTS = ("4", "51", "52", "53", "54", "55", "34", "37", "6011", "65", "35", "36", "38")
FOR_WORDS = frozenset("call phone tel mobile fax contact email mail e-mail write card visa mastercard amex credit ip host server address login user password passwd token secret key auth reach text".split())
AGAINST_WORDS = frozenset("version page pages isbn issn order invoice chapter section figure table serial part no number line".split())
_WORD = re.compile(r"[A-Za-z-]+")


def labels(t: str, kind: int, s: int, e: int, base: bool) -> int:
    """Votes of the four labelers (0 bad, 1 abstains, 2 good), packed to base 3 with the kind on top and one bit for a candidate."""
    x = t[s:e]
    d = _digits(x)
    # form
    if base:
        form = 2
    elif kind == 3:
        form = 2 if d[0] in "23456789" and d[3] in "23456789" else 0
    elif kind == 4:
        form = 2 if len(x) >= 12 and d and len(d) < len(x) else 0
    elif kind == 2:
        form = 0
    else:
        form = 1
    # gazetteer
    if kind == 0:
        gaz = 2 if re.split(r"[.\])]", x)[-1].strip().lower() in ENDINGS else 0
    elif kind == 2:
        gaz = 2 if d.startswith(CARD_STARTS) else 0
    elif kind == 1:
        gaz = 0 if d.startswith("0") else 2
    elif kind == 3:
        gaz = 2 if x.startswith("+") or d[:3] != d[3:6] else 1
    else:
        gaz = 2
    # context
    words = {w.lower() for w in _WORD.findall(t[max(0, s - 32) : s])[-3:]}
    context = 2 if words & FOR_WORDS else 0 if words & AGAINST_WORDS else 1
    # make-up
    body = d if kind != 4 and d else x
    make = 0 if len(set(body)) <= 2 else 2 if len(set(body)) >= 5 else 1
    return (((kind * 3 + form) * 3 + gaz) * 3 + context) * 3 + make


def unpack(code: int) -> tuple[int, tuple[int, ...]]:
    votes = []
    for _ in range(4):
        code, v = divmod(code, 3)
        votes.append(v - 1)
    return code, tuple(reversed(votes))


def find_spans(t: str) -> list[tuple[int, int, int, int, bool]]:
    """(kind, start, end, code, is base) of base spans and candidates that overlap none of their kind."""
    cards, failed = _cards(t)
    base = [(0, _emails(t)), (1, _ips(t)), (2, cards), (3, _phones(t))]
    more: list[tuple[int, int, int]] = [(2, s, e) for s, e in failed]
    if _MARK.search(t):
        more += [(0, m.start(), m.end()) for m in _MASKED.finditer(t)]
    if "=" in t or ":" in t:
        more += [(4, m.start(1), m.end(1)) for m in _SECRET.finditer(t)]
    more += [(3, m.start(), m.end()) for m in _LOCALPHONE.finditer(t)]
    out = [(k, s, e, labels(t, k, s, e, True), True) for k, spans in base for s, e in spans]
    if more:
        # Cards and phones are both digits and may not overlap each other either. Spans of a group in order, so an overlap can only be with a neighbour.
        taken = {g: sorted((s, e) for k, s, e, _, _ in out if (2 if k == 3 else k) == g) for g in {2 if k == 3 else k for k, _, _ in more}}
        reach = {g: list(accumulate((e for _, e in xs), max)) for g, xs in taken.items()}
        for k, s, e in more:
            g = 2 if k == 3 else k
            i = bisect_left(taken[g], (e, -1))
            if not i or reach[g][i - 1] <= s:
                out.append((k, s, e, labels(t, k, s, e, False), False))
    return sorted(out)


_SPANS = "doc_id long, v long, spans array<struct<k:int,s:int,e:int,code:int,base:boolean>>"


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kind = pa.list_(pa.struct([("k", pa.int32()), ("s", pa.int32()), ("e", pa.int32()), ("code", pa.int32()), ("base", pa.bool_())]))
    names = ("k", "s", "e", "code", "base")
    for b in batches:
        spans = [[dict(zip(names, x, strict=True)) for x in find_spans(t.as_py())] for t in b.column(1)]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(spans, kind)], ["doc_id", "v", "spans"])


def fit_labelers(counts: list[tuple[tuple[int, ...], int]], rounds: int = 50) -> tuple[float, list[float]]:
    """(share of true spans, P(vote is right) by labeler) of one kind, by expectation-maximisation; abstentions carry nothing.

    Labelers start at 0.75 and keep ten pseudo-votes of that rate; rates stay in 0.55 .. 0.98.
    """
    rates, prior = [0.75] * 4, 0.7
    for _ in range(rounds):
        post = [_posterior(prior, rates, v) for v, _ in counts]
        total = sum(n for _, n in counts)
        prior = (sum(p * n for p, (_, n) in zip(post, counts, strict=True)) + 7) / (total + 10)
        for k in range(4):
            right = sum((p if v[k] > 0 else 1 - p) * n for p, (v, n) in zip(post, counts, strict=True) if v[k])
            cast = sum(n for v, n in counts if v[k])
            rates[k] = min(0.98, max(0.55, (right + 7.5) / (cast + 10)))
    return prior, rates


def _posterior(prior: float, rates: list[float], votes: tuple[int, ...]) -> float:
    z = math.log(prior / (1 - prior)) + sum(v * math.log(r / (1 - r)) for v, r in zip(votes, rates, strict=True))
    return 1 / (1 + math.exp(-max(-50, min(50, z))))


def _features(kind: int, votes: tuple[int, ...]) -> list[float]:
    one = [0.0] * len(KINDS)
    one[kind] = 1.0
    return one + [float(v > 0) for v in votes] + [float(v < 0) for v in votes]


def train(counts: list[tuple[int, int]], steps: int = 25, ridge: float = 1.0) -> dict[int, float]:
    """Probability by code, from a logistic classifier on kind and votes fitted to the posteriors. ``counts`` holds (code, spans), at most 405 rows."""
    rows = [(*unpack(c), n, c) for c, n in counts]
    if not rows:
        return {}
    target = {}
    for kind in {r[0] for r in rows}:
        prior, rates = fit_labelers([(v, n) for k, v, n, _ in rows if k == kind])
        for k, v, _, c in rows:
            if k == kind:
                target[c] = _posterior(prior, rates, v)
    x = np.array([_features(k, v) for k, v, _, _ in rows])
    y = np.array([target[r[3]] for r in rows])
    n = np.array([float(r[2]) for r in rows])
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (n * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ x + ridge * np.eye(len(w))
        w += np.linalg.solve(h, x.T @ (n * (y - p)) - ridge * w)
    p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
    return {r[3]: float(q) for r, q in zip(rows, p, strict=True)}


def detect(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """doc_id, v (hash of the text) and spans (array of kind, start, end, base), in code points, for each row. Null text is empty.

    Texts are read once; their spans are written and the votes on them counted, which gives a few hundred rows to fit on whatever the input.
    """
    found = durable(docs.select("doc_id", text_of().alias("text"), F.xxhash64(text_of()).alias("v")).mapInArrow(_extract, _SPANS))
    counts = [(r["code"], r["count"]) for r in found.select(F.explode("spans").alias("x")).groupBy("x.code").count().collect()]
    kept = [c for c, p in train(counts).items() if p >= threshold]
    return found.select("doc_id", "v", F.filter("spans", lambda x: x["base"] | x["code"].isin(kept)).alias("spans"))


def masked(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """``docs`` with spans in the text replaced by their kind in angle brackets; of overlapping ones the first counts. Rows join on doc_id and the text's hash, so a row gets the spans of
    its own text only, whatever rows share its id. Equal rows are masked alike. Null text stays null."""
    keyed = set_aside(docs, "doc_id", "text").withColumn("_v", F.xxhash64(text_of()))
    spans = detect(docs, threshold).where(F.size("spans") > 0).select(F.col("doc_id").alias("_d"), F.col("v").alias("_w"), F.transform("spans", lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["k"].alias("k"))).alias("_x")).dropDuplicates(["_d", "_w"])
    j = keyed.join(spans, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("_v") == F.col("_w")), "left")
    names = F.array(*(F.lit(k) for k in KINDS))
    fill = F.aggregate(
        F.array_sort("_x"),
        F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out")),
        lambda a, x: F.struct(F.greatest(a["at"], x["e"]).alias("at"), F.when(x["s"] >= a["at"], F.concat(a["out"], F.array(F.substring(F.col("text"), a["at"] + 1, x["s"] - a["at"]), F.concat(F.lit("<"), names[x["k"]], F.lit(">"))))).otherwise(a["out"]).alias("out")),
        lambda a: F.concat(F.array_join(a["out"], ""), F.substring(F.col("text"), a["at"] + 1, F.length("text"))),
    )
    done = j.withColumn("_masked", F.when(F.col("_x").isNull(), F.col("text")).otherwise(fill)).withColumn("text", F.col("_masked"))
    return done.select(*brought_back(docs, "doc_id", "text"))


def report(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """doc_id, base counts by kind, hash of the base spans, all spans as text, n_secret and n_found (spans of all kinds)."""
    d = detect(docs, threshold)
    names = F.array(*(F.lit(k) for k in KINDS))
    listed = lambda xs: F.array_join(F.transform(xs, lambda x: F.concat_ws(":", names[x["k"]], x["s"].cast("string"), x["e"].cast("string"))), ",")
    base = F.filter("spans", lambda x: x["base"])
    count = lambda xs, k: F.size(F.filter(xs, lambda x: x["k"] == k)).cast("long")
    return d.select("doc_id", *(count(base, i).alias(f"n_{k}") for i, k in enumerate(KINDS[:4])), F.sha2(listed(base), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"), count(F.col("spans"), 4).alias("n_secret"), F.size("spans").cast("long").alias("n_found"))
