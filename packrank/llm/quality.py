"""Quality rules as weak supervision: rules vote or abstain, expectation-maximisation weighs them.

Only DataFrame functions touch the rows. The driver sees one row for each pattern of votes (3 to the power of the number
of rules at most) and estimates from it how reliable each rule is.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD_CHAR, brought_back, durable, set_aside, text_of, words_of

SYMBOLS = "[#*$%&|<>]"


def base_measures(docs: DataFrame) -> DataFrame:
    """``docs`` with ``_m``: struct of n_words, word_chars, n_symbols, n_dup_lines, n_lines, n_repeat_words, n_clean_words, n_upper, n_shouts.

    Whole texts; null text counts as empty (all zero). Repeated three-word windows are found by sorting (hash, position) pairs inside
    the row, so nothing is shuffled and a long text costs n log n.
    """
    d = docs.withColumn("_t", text_of()).withColumn("_w", words_of(F.col("_t")))
    d = d.withColumn("_l", F.filter(F.split("_t", "\n"), lambda x: x.rlike(WORD_CHAR)))
    d = d.withColumn(
        "_h",
        F.when(F.size("_w") >= 3, F.transform(F.sequence(F.lit(0), F.size("_w") - 3), lambda i: F.xxhash64(F.col("_w")[i], F.col("_w")[i + 1], F.col("_w")[i + 2]))).otherwise(F.array().cast("array<bigint>")),
    )
    d = d.withColumn("_s", F.when(F.size(F.array_distinct("_h")) < F.size("_h"), F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    same = lambda t, k: ((k > 0) & (F.col("_s")[F.greatest(k - 1, F.lit(0))]["h"] == t["h"])) | ((k < F.size("_s") - 1) & (F.col("_s")[F.least(k + 1, F.size("_s") - 1)]["h"] == t["h"]))
    d = d.withColumn("_p", F.sort_array(F.transform(F.filter("_s", same), lambda t: t["i"])))
    covered = F.aggregate("_p", F.struct(F.lit(-3).alias("last"), F.lit(0).cast("long").alias("n")), lambda a, p: F.struct(p.alias("last"), (a["n"] + F.least(F.lit(3), p - a["last"])).alias("n")), lambda a: a["n"])
    # A generator of one row: filters on the measures stay above it instead of repeating the work.
    return d.withColumn("_m", F.explode_outer(F.array(
        F.struct(
            F.size("_w").cast("long").alias("n_words"),
            F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
            F.regexp_count("_t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
            (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
            F.size("_l").cast("long").alias("n_lines"),
            F.coalesce(covered, F.lit(0).cast("long")).alias("n_repeat_words"),
            F.size(F.filter("_w", lambda w: w.rlike("^[\\p{L}'-]+[.,;:!?]?$"))).cast("long").alias("n_clean_words"),
            F.regexp_count("_t", F.lit("\\p{Lu}")).cast("long").alias("n_upper"),
            F.regexp_count("_t", F.lit("!")).cast("long").alias("n_shouts"),
        )
    ))).drop("_t", "_w", "_l", "_h", "_s", "_p")


def base_failed(m):
    return (m["n_words"] < 50) | (100 * m["n_repeat_words"] > 50 * m["n_words"])


@dataclass(frozen=True)
class Rule:
    """A vote of 1 (good), -1 (bad) or 0 (abstains) from the measures."""

    name: str
    good: object
    bad: object

    def vote(self, m):
        return F.when(self.good(m), 1).when(self.bad(m), -1).otherwise(0)


def _never(m):
    return F.lit(False)


#: Two rules know good prose; the others only name one kind of junk and abstain otherwise.
RULES = (
    Rule("clean_words", lambda m: 10 * m["n_clean_words"] >= 9 * m["n_words"], lambda m: 10 * m["n_clean_words"] < 7 * m["n_words"]),
    Rule("repeats", lambda m: 20 * m["n_repeat_words"] <= m["n_words"], lambda m: 10 * m["n_repeat_words"] > 3 * m["n_words"]),
    Rule("symbols", _never, lambda m: 10 * m["n_symbols"] > m["n_words"]),
    Rule("capitals", _never, lambda m: 10 * m["n_upper"] > 4 * m["word_chars"]),
    Rule("shouts", _never, lambda m: 10 * m["n_shouts"] > m["n_words"]),
    Rule("word_length", _never, lambda m: (m["word_chars"] < 2 * m["n_words"]) | (m["word_chars"] > 14 * m["n_words"])),
    Rule("dup_lines", _never, lambda m: 10 * m["n_dup_lines"] > 6 * m["n_lines"]),
)


@dataclass(frozen=True)
class VoteModel:
    """Estimated share of good rows and, by rule, the chances of a bad vote, an abstention and a good vote among good rows and among bad ones."""

    prior: float
    good: tuple[tuple[float, float, float], ...]
    bad: tuple[tuple[float, float, float], ...]

    def log_odds(self, votes) -> float:
        """An abstention weighs by its own rates: nothing where both classes abstain alike."""
        z = math.log(self.prior / (1 - self.prior))
        for k, v in enumerate(votes):
            z += math.log(self.good[k][v + 1] / self.bad[k][v + 1])
        return z

    def accuracy(self, k: int) -> float:
        """Chance that a vote of the rule is right, over the votes it casts."""
        right = self.prior * self.good[k][2] + (1 - self.prior) * self.bad[k][0]
        wrong = self.prior * self.good[k][0] + (1 - self.prior) * self.bad[k][2]
        return right / (right + wrong)


#: Beliefs to start from: shares of bad votes, abstentions and good votes in each class for rules that can vote both ways, and for those that can only vote bad; share of good rows.
BOTH_WAYS = ((0.02, 0.18, 0.80), (0.50, 0.30, 0.20))
ONE_WAY = ((0.02, 0.98, 0.0), (0.30, 0.70, 0.0))
SHARE_GOOD = 0.9


def fit_votes(patterns: list[tuple[tuple[int, ...], int]], n_rules: int, rounds: int = 60, tie: float = 0.02, one_way: tuple[bool, ...] | None = None) -> VoteModel:
    """Expectation-maximisation over counted vote patterns, with three outcomes by rule and class: bad, abstains, good.

    The beliefs to start from stay as pseudo-rows worth ``tie`` of all rows, which fixes which class is the good one and keeps outcomes that were never seen possible.
    No rows at all leave those beliefs.
    """
    total = sum(n for _, n in patterns)
    one_way = one_way or (False,) * n_rules
    floor = 1e-6
    start = [tuple(tuple(max(floor, x) for x in side) for side in (ONE_WAY if one_way[k] else BOTH_WAYS)) for k in range(n_rules)]
    model = VoteModel(SHARE_GOOD, tuple(s[0] for s in start), tuple(s[1] for s in start))
    if not total:
        return model
    extra = max(1.0, tie * total)
    for _ in range(rounds):
        post = [1 / (1 + math.exp(-max(-60, min(60, model.log_odds(v))))) for v, _ in patterns]
        mass = sum(p * n for p, (_, n) in zip(post, patterns, strict=True))
        sides = []
        for side, weight in ((0, mass), (1, total - mass)):
            share = [(1 - p if side else p) * n for p, (_, n) in zip(post, patterns, strict=True)]
            sides.append(tuple(tuple((sum(x for x, (v, _) in zip(share, patterns, strict=True) if v[k] == o) + extra * start[k][side][o + 1]) / (weight + extra * sum(start[k][side])) for o in (-1, 0, 1)) for k in range(n_rules)))
        model = VoteModel((mass + SHARE_GOOD * extra) / (total + extra), *sides)
    return model


def vote_code(m, rules=RULES):
    code = F.lit(0)
    for k, r in enumerate(rules):
        code = code + (r.vote(m) + 1) * 3**k
    return code.cast("int")


def decode_votes(code: int, n_rules: int) -> tuple[int, ...]:
    return tuple(code // 3**k % 3 - 1 for k in range(n_rules))


def fit_rules(coded: DataFrame, rules=RULES) -> tuple[VoteModel, list[int]]:
    """(model, codes whose posterior is 0.5 or more). One aggregate of column ``code`` with partial sums; at most 3 ** len(rules) rows reach the driver."""
    rows = coded.groupBy("code").count().collect()
    votes = {r["code"]: decode_votes(r["code"], len(rules)) for r in rows}
    model = fit_votes([(votes[r["code"]], r["count"]) for r in rows], len(rules), one_way=tuple(r.good is _never for r in rules))
    return model, accepted(model, votes)


def accepted(model: VoteModel, votes: dict[int, tuple[int, ...]]) -> list[int]:
    return sorted(c for c, v in votes.items() if model.log_odds(v) >= 0)


def posterior(model: VoteModel, code, n_rules: int):
    """Column: probability that a row with this code of votes is good."""
    z = F.lit(math.log(model.prior / (1 - model.prior)))
    for k in range(n_rules):
        v = F.pmod(F.floor(code / 3**k), F.lit(3))
        z = z + F.element_at(F.array(*(F.lit(math.log(g / b)) for g, b in zip(model.good[k], model.bad[k], strict=True))), (v + 1).cast("int"))
    return 1 / (1 + F.exp(-z))


def score_quality(docs: DataFrame, rules=RULES) -> DataFrame:
    """One row per row of ``docs``: doc_id, measures, base_failed, kept, votes (packed to base 3) and p_good, the posterior.

    Measures are computed once and written (a few numbers per document); votes are counted and applied on those. Null text counts as empty and fails.
    Rows with a null id are kept; an empty table gives an empty result.
    """
    m = F.col("_m")
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    measured = durable(base_measures(docs.select("doc_id", "text")).select("doc_id", *(m[c].alias(c) for c in names), base_failed(m).alias("base_failed"), vote_code(m, rules).alias("code")))
    model, good = fit_rules(measured, rules)
    return measured.select("doc_id", *names, "base_failed", (~F.col("base_failed") & F.col("code").isin(good)).alias("kept"), F.col("code").alias("votes"), F.round(posterior(model, F.col("code"), len(rules)), 9).alias("p_good"))


def keep_good(docs: DataFrame, rules=RULES) -> DataFrame:
    """Rows of ``docs`` that pass, all columns kept; the others' texts are not even written. Each text is measured once.

    Votes of all rows, failed ones too, go into the estimate. Null and empty texts fail. An empty table gives an empty result.
    """
    m = F.col("_m")
    coded = base_measures(set_aside(docs, "text")).select(base_failed(m).alias("failed"), vote_code(m, rules).alias("code"), "text", "_rest")
    held = durable(coded.select("failed", "code", *(F.when(~F.col("failed"), F.col(c)).alias(c) for c in ("text", "_rest"))))
    _, good = fit_rules(held, rules)
    return held.where(~F.col("failed") & F.col("code").isin(good)).select(*brought_back(docs, "text"))


#: DuckDB: the measures (the estimated verdict has no SQL form).
MEASURES_SQL = r"""
WITH w AS (SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
l AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM w) WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id),
x AS (SELECT doc_id, unnest(ws) AS w1, generate_subscripts(ws, 1) AS pos FROM w),
y AS (SELECT *, lead(w1, 1) OVER o AS w2, lead(w1, 2) OVER o AS w3 FROM x WINDOW o AS (PARTITION BY doc_id ORDER BY pos)),
f AS (SELECT doc_id, pos FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, w1, w2, w3) AS c FROM y WHERE w3 IS NOT NULL) WHERE c > 1),
r AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([pos, pos + 1, pos + 2]) AS p FROM f) GROUP BY doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, len(array_to_string(ws, ''))::BIGINT AS word_chars, len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols,
       coalesce(l.n_dup_lines, 0)::BIGINT AS n_dup_lines, coalesce(r.n, 0)::BIGINT AS n_repeat_words, (len(ws) < 50 OR 100 * coalesce(r.n, 0) > 50 * len(ws)) AS base_failed
FROM w LEFT JOIN l ON w.doc_id = l.doc_id LEFT JOIN r ON w.doc_id = r.doc_id
"""
