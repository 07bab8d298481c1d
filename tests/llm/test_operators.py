"""Operators against brute force on a small table with every awkward row."""

import hashlib
import math
import random
import re
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from packrank.llm import linededup, mixing, mtree, pieces, pii, quality, rollups, sharding, simhash, substrings
from packrank.llm.anchors import anchors, gram_hashes
from packrank.llm.common import _written, smallest_reachable
from packrank.llm.suffix import suffix_array

WORDS = "the of and this in with red blue green table house water stone light".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, _size long, fps string, k int"


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "", "ly", "ed", "s"]) + str(rng.randint(0, 40)) * (rng.random() < 0.5) for _ in range(n))


def rows():
    rng = random.Random(4)
    passage = prose(rng, 120)
    lines = "\n".join(prose(rng, 8) for _ in range(40))
    out = [(i, prose(rng, 150) + ("\n" + passage + "\n" if i % 3 == 0 else "") + prose(rng, 20), "en", f"src{i % 4}") for i in range(30)]
    out += [(40 + i, prose(rng, 10) + "\n" + lines + "\n" + prose(rng, 10), "en", "src0") for i in range(4)]
    base = prose(rng, 200)
    out += [(50, base, "en", "src1"), (51, base, "en", "src1"), (52, base.replace("stone", "rock", 1), "en", "src2")]
    out += [(60, None, None, None), (61, "", "en", "src0"), (62, " \n\t ", "en", "src0"), (63, "one", "en", "src3"), (64, "A b A b A b A b", "fr", "src3")]
    out += [(None, prose(rng, 70), "en", "src1"), (65, "x" * 5000, "en", "src2"), (66, "é日本 \U0001f600 " * 60, "xx", "src2"), (50, base, "en", "src1")]
    out += [(67, "mail bob.x@a-b.co.uk, 10.0.0.1 or 999.1.1.1; card 4111 1111 1111 1111; call +1 (555) 123-4567 password=abcd1234efgh9 @@ a@b", "en", "src0")]
    return [(*r, len(r[1] or ""), 7, "clash", 3) for r in out]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(rows(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def texts():
    return [(r[0], r[1] or "") for r in rows()]


def same(df, want):
    assert sorted(map(str, (tuple(r) for r in df.collect()))) == sorted(map(str, want))


def sql(query):
    con = duckdb.connect()
    con.execute("CREATE TABLE documents(doc_id BIGINT, text VARCHAR, lang VARCHAR, source VARCHAR)")
    con.executemany("INSERT INTO documents VALUES (?, ?, ?, ?)", [r[:4] for r in rows()])
    return con.sql(query).fetchall()


def test_mixing(docs, empty):
    got = [tuple(r)[:5] for r in mixing.report(docs).collect()]
    assert sorted(map(str, got)) == sorted(map(str, sql(mixing.OP1_SQL)))
    assert all(t <= 2 * s for _, s, _, _, t in got)
    assert sum(t for *_, t in got) == pytest.approx(1.5 * sum(s for _, s, *_ in got), rel=0.1)
    assert {r["_size"] for r in mixing.mix(docs).select("_size").collect()} == {7}
    assert mixing.report(empty).count() == 0


def test_shards_share_no_task(spark, docs, monkeypatch):
    """A partition holds one shard; a shard has several only where its words ask for them, and the rows are the same."""
    many = docs.where("doc_id IS NOT NULL").select("doc_id", "source", "text")
    where = lambda: mixing.mix(many, levels=1).withColumn("p", F.spark_partition_id()).select("p", "mix_shard", "doc_id").collect()
    whole = where()
    monkeypatch.setattr(mixing, "WORDS_IN_TASK", 1)
    split = where()
    assert whole and all(r["p"] == r["mix_shard"] for r in whole) and all(r["p"] // 2 == r["mix_shard"] for r in split)
    assert len({r["p"] for r in split}) > len({r["p"] for r in whole})
    assert sorted((r["mix_shard"], r["doc_id"]) for r in whole) == sorted((r["mix_shard"], r["doc_id"]) for r in split)


def test_mixing_moves_texts_once(spark, docs):
    """Block tables go to the texts, whatever the planner takes for small; texts move once, to their shards, and those of edge blocks once before."""
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = mixing.mix(docs)._jdf.queryExecution().sparkPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "SortMergeJoin" not in plan and "ShuffledHashJoin" not in plan


def test_split_is_exact_and_hypergeometric(spark):
    quotas = spark.createDataFrame([("a", 40), ("b", 7), (None, 17)], "source string, n long")
    per = defaultdict(int)
    means = Counter()
    for seed in range(6):
        shard = Counter()
        for r in mixing.split_quotas(quotas, 2, seed).collect():
            per[(seed, r["source"])] += r["n"]
            shard[r["shard"]] += r["n"]
            means[r["source"]] += r["n"] if r["shard"] == 0 else 0
        assert sorted(shard.values()) == [16, 16, 16, 16]
    assert {v for k, v in per.items() if k[1] == "a"} == {40} and {v for k, v in per.items() if k[1] is None} == {17}
    assert abs(means["a"] / 6 - 10) < 3


def test_sharding(docs, empty):
    owner = sharding.slot_table(tuple("abcde"), 101)
    assert max(Counter(owner).values()) - min(Counter(owner).values()) <= 1
    fewer = sharding.slot_table(tuple("abcd"), 101)
    kept = sum("abcde"[x] == "abcd"[y] for x, y in zip(owner, fewer, strict=True) if x != 4)
    assert kept > 0.7 * sum(x != 4 for x in owner)
    with pytest.raises(ValueError):
        sharding.slot_table(("a",), 100)
    same(sharding.place(docs).select("doc_id", "slot", "shard"), sql(sharding.oracle()))
    assert sharding.place(empty).count() == 0


def runs_by_hand(rows):
    """(row number, text left, lines removed) by the definition: chunks, and chunks with a neighbouring line, whose earliest place is another."""

    def ranges(t):
        w = [(i + 1, hashlib.md5(x.encode()).hexdigest()) for i, x in enumerate((t or "").split("\n")) if x.strip(" \t\n\v\f\r")]
        x = [int(h[:8], 16) for _, h in w]
        ends = [j for j in range(1, len(w) + 1) if j == len(w) or (x[j - 1] * 1_000_003 + x[j]) % 2_147_483_647 % 8]
        found, s = set(), 1
        for e in ends:
            found |= {(a, b) for a, b in ((s, e), (s, e + 1), (s - 1, e)) if 1 <= a < b <= len(w)}
            s = e + 1
        return [(w[a - 1][0], w[b - 1][0], tuple(h for _, h in w[a - 1 : b])) for a, b in found]

    order = sorted(range(len(rows)), key=lambda i: (rows[i][0] is None, rows[i][0] or 0, simhash._signed(xxhash.xxh64_intdigest((rows[i][1] or "").encode(), 42)), i))
    first, seen, out = {}, set(), {}
    for i in order:
        for a, _, g in sorted(ranges(rows[i][1])):
            first.setdefault(g, (i, a))
    for i in order:
        d, t = rows[i][:2]
        again = (d, t) in seen
        seen.add((d, t))
        gone = {k for a, b, g in ranges(t) if again or first[g] != (i, a) for k in range(a, b + 1)}
        out[i] = (None if t is None else "\n".join(x for k, x in enumerate(t.split("\n"), 1) if k not in gone), len(gone), len([k for k in gone if k - 1 not in gone]))
    return [(rows[i][0], *out[i]) for i in range(len(rows))]


def test_line_dedup(docs, empty):
    got = linededup.drop_repeated_runs(docs)
    same(got.select("doc_id", "text", "n_removed", "n_runs"), runs_by_hand(rows()))
    assert got.columns == [*docs.columns, "n_removed", "n_runs"] and {r["fps"] for r in got.collect()} == {"clash"}
    assert linededup.drop_repeated_runs(empty).count() == 0
    # The SQL names the first place by doc_id alone, so its rows are those whose id is unique and not null.
    unique = [r for r in rows() if r[0] not in (None, 50)]
    con = duckdb.connect()
    con.execute("CREATE TABLE documents(doc_id BIGINT, text VARCHAR)")
    con.executemany("INSERT INTO documents VALUES (?, ?)", [r[:2] for r in unique])
    kept = {d: (n, k, hashlib.sha256((t or "").encode()).hexdigest()) for d, t, n, k in runs_by_hand(unique)}
    assert {r[0]: r[1:] for r in con.sql(linededup.OP3_SQL).fetchall()} == kept


def test_line_dedup_of_null_and_repeated_ids(spark):
    rng = random.Random(21)
    passage = "\n".join(prose(rng, 9) for _ in range(40))
    out = [(None, prose(rng, 9) + "\n" + passage + "\n" + prose(rng, 9)) for _ in range(3)]
    out += [(7, passage), (7, passage), (7, prose(rng, 8) + "\n" + passage), (3, "x y\nx y\nx y\n\nx y"), (4, None), (5, ""), (None, None), (6, "\n\n")]
    out += [(100 + i, f"{i}\n" * 3 + "same a\n \nsame b\n" + prose(rng, 9)) for i in range(300)]
    out += [(500, "\n".join(f"line {i % 700}" for i in range(30_000)))]
    got = linededup.drop_repeated_runs(spark.createDataFrame(out, "doc_id long, text string").repartition(5))
    want = runs_by_hand(out)
    same(got.select("doc_id", "text", "n_removed", "n_runs"), want)
    assert sorted(n for d, _, n, _ in want if d is None)[-3:] == [40, 40, 40]


def test_mtree(spark):
    rng = np.random.default_rng(3)
    vs = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(300)] + [(400 + i, [0.5] * 8) for i in range(150)]
    vs += [(900, None), (901, [1.0, None] + [0.0] * 6), (902, [float("nan")] + [0.0] * 7), (903, [float("inf")] + [0.0] * 7), (None, [1.0] * 8)]
    v = mtree.integer_vectors(spark.createDataFrame(vs, "vec_id long, embedding array<float>"))
    got = mtree.top_inner(v, v.where("vec_id % 50 = 0"), 5, block=100, queries_at_once=4)
    x = {i: np.floor(np.array(e, np.float32).astype(float) * 256).astype(int) for i, e in vs[:450]}
    want = []
    for q in (i for i in x if i % 50 == 0):
        best = sorted(((-int(x[q] @ x[j]), j) for j in x if j != q))[:5]
        want += [(q, n + 1, j, -s) for n, (s, j) in enumerate(best)]
    same(got, want)
    few = v.where("vec_id < 3")
    assert mtree.top_inner(few, few.where("vec_id = 0"), 5).count() == 2
    assert mtree.top_inner(v.where("false"), v.where("false"), 5).count() == 0
    tree = mtree.MTree(np.arange(3000), rng.integers(-300, 300, (3000, 2)))
    seen = [0]
    tree.search(np.array([290, 290]), 1, -1, seen)
    assert seen[0] < 1500


def brute_base(t):
    kinds = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]
    out = []
    for k, rx in enumerate(kinds):
        for m in re.finditer(rx, t):
            d = [int(c) for c in m.group() if c in "0123456789"]
            s = sum(x if i % 2 == 0 else 2 * x - 9 * (x > 4) for i, x in enumerate(reversed(d)))
            if (k == 0 or k == 1 and all(int(p) <= 255 for p in m.group().split(".")) or k == 2 and 13 <= len(d) <= 19 and s % 10 == 0 or k == 3 and 9 <= len(d) <= 15):
                out.append((k, *m.span()))
    return out


def test_pii(docs, empty):
    rng = random.Random(8)
    for _ in range(1500):
        t = "".join(rng.choice("ab.@+-0123 ()4é5%") for _ in range(rng.randint(0, 60)))
        assert pii.base_spans(t) == brute_base(t), t
    got = {r["doc_id"]: r for r in pii.report(docs).collect()}
    for d, t in texts():
        base = ",".join(f"{pii.KINDS[k]}:{s}:{e}" for k, s, e in brute_base(t))
        assert got[d]["base_sha256"] == hashlib.sha256(base.encode()).hexdigest()
        assert set(base.split(",")) - {""} <= set(got[d]["spans"].split(","))
    assert "secret:" in got[67]["spans"] and got[67]["n_ip"] == 1
    assert "<email>" in [r["text"] for r in pii.masked(docs).where("doc_id = 67").collect()][0]
    assert pii.report(empty).count() == 0


def test_simhash(docs, empty):
    def fp(t):
        ws = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), t))
        sh = [" ".join(ws[i : i + 3]) for i in range(max(1, len(ws) - 2))] if ws else []
        hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)) if hs else 0

    f = [(d, fp(t)) for d, t in texts()]
    comp = list(range(len(f)))
    for i in range(len(f)):
        for j in range(i):
            if (f[i][1] ^ f[j][1]).bit_count() <= 2:
                a, b = comp[i], comp[j]
                comp = [min(a, b) if c in (a, b) else c for c in comp]
    low = {c: min((d for (d, _), k in zip(f, comp, strict=True) if k == c and d is not None), default=None) for c in comp}
    same(simhash.components(docs), [(d, f"{x:016x}", low[c]) for (d, x), c in zip(f, comp, strict=True)])
    assert simhash.components(empty).count() == 0


def test_links_of_crowded_shards(spark, monkeypatch):
    monkeypatch.setattr(simhash, "SHARD", 20)
    rng = random.Random(2)
    vals = {rng.getrandbits(20) for _ in range(300)} | {(1 << 63) | rng.getrandbits(8) for _ in range(80)}
    vals |= {v ^ (1 << rng.randrange(64)) for v in list(vals)[:60]}
    signed = [simhash._signed(v) for v in vals]
    df = spark.createDataFrame([(v,) for v in signed], "fp long")
    got = {r["node"]: r["root"] for r in smallest_reachable(simhash.links_within(df, 2)).collect()}
    up = {v: v for v in vals}

    def find(v):
        while up[v] != v:
            v = up[v]
        return v

    vl = sorted(vals)
    for i, a in enumerate(vl):
        for b in vl[:i]:
            if (a ^ b).bit_count() <= 2:
                up[find(a)] = find(b)
    groups = defaultdict(set)
    for v in vl:
        groups[find(v)].add(simhash._signed(v))
    for g in groups.values():
        assert {got.get(x, x) for x in g} == {min(g)}


def test_near_groups_keep_one(docs, empty):
    left = {r["doc_id"] for r in simhash.keep_one(docs).collect()}
    assert 50 in left and 51 not in left and 52 not in left and set(range(1, 30)) <= left
    assert simhash.keep_one(empty).count() == 0


def test_quality(docs, empty):
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    want = []
    for d, t in texts():
        ws = re.findall(r"[^\x20\x09-\x0D]+", t)
        tri = [tuple(ws[i : i + 3]) for i in range(len(ws) - 2)]
        c = Counter(tri)
        rep = {j for i, x in enumerate(tri) if c[x] > 1 for j in (i, i + 1, i + 2)}
        ls = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want.append((d, len(ws), sum(map(len, ws)), len(re.findall(r"[#*$%&|<>]", t)), len(ls) - len(set(ls)), len(rep), len(ws) < 50 or 100 * len(rep) > 50 * len(ws)))
    got = quality.score_quality(docs)
    same(got.select(*cols), want)
    assert got.where("base_failed AND kept").isEmpty() and quality.score_quality(empty).count() == 0
    assert {r["doc_id"] for r in quality.keep_good(docs).collect()} == {r["doc_id"] for r in got.where("kept").collect()}


def test_vote_model_finds_reliable_rules():
    rng = random.Random(1)
    c = Counter()
    for _ in range(4000):
        good = rng.random() < 0.8
        c[tuple(-1 if (not good and rng.random() < p) or (good and rng.random() < 0.01) else 0 for p in (0.9, 0.7, 0.3))] += 1
    m = quality.fit_votes(list(c.items()), 3, one_way=(True,) * 3)
    assert m.bad[0][0] > m.bad[1][0] > m.bad[2][0] and 0.7 < m.prior < 0.9


def test_abstentions_weigh_by_their_own_rates():
    rng = random.Random(2)
    c, truth = Counter(), Counter()
    for _ in range(6000):
        good = rng.random() < 0.7
        v = tuple(0 if rng.random() < away else (1 if good == (rng.random() < right) else -1) for right, away in ((0.95, 0.3), (0.8, 0.1), (0.9, 0.6)))
        c[v] += 1
        truth[(v, good)] += 1
    m = quality.fit_votes(list(c.items()), 3)
    right = sum(n for (v, good), n in truth.items() if (m.log_odds(v) >= 0) == good)
    assert right / 6000 > 0.88
    assert abs(m.accuracy(0) - 0.95) < 0.04 and abs(m.accuracy(1) - 0.8) < 0.05
    assert abs(m.log_odds((0, 0, 0)) - math.log(m.prior / (1 - m.prior))) < 0.6


def test_suffix_array():
    rng = random.Random(6)
    for _ in range(400):
        t = [rng.randint(1, rng.choice([1, 2, 3, 9])) for _ in range(rng.randint(0, 40))]
        assert suffix_array(np.array(t, np.int64)).tolist() == sorted(range(len(t)), key=lambda i: t[i:])


def test_anchors_depend_on_content():
    rng = np.random.default_rng(5)
    for alphabet in (1, 2, 26):
        d = rng.integers(97, 97 + alphabet, 1500).astype(np.uint8)
        h, p, f, last = anchors(d)
        g = gram_hashes(d)
        assert f[0] == 0 and last[-1] == len(d) - 400 and (f[1:] == last[:-1] + 1).all()
        for a, q in zip(p, f, strict=True):
            assert q + int(np.argmin(g[q : q + 377])) == a
    assert len(anchors(np.zeros(399, np.uint8))[0]) == 0


@pytest.mark.parametrize("crowd", [30_000, 1])
def test_substrings(docs, empty, monkeypatch, crowd):
    monkeypatch.setattr(substrings, "CROWD", crowd)
    data = [(d, t.encode()) for d, t in texts()]
    seen = Counter(b[i : i + 400] for _, b in data for i in range(len(b) - 399))
    want = []
    for d, b in data:
        gone = np.zeros(len(b) + 1, bool)
        for i in range(len(b) - 399):
            if seen[b[i : i + 400]] > 1:
                gone[i : i + 400] = True
        want.append((d, len(b), int(gone.sum()), int((np.diff(gone.astype(int), prepend=0) == 1).sum()), hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=False) if not g)).hexdigest()))
    same(substrings.removal_report(docs), want)
    assert substrings.removal_report(empty).count() == 0


def test_substrings_leave_only_their_spans(spark, docs):
    """Keys and contexts are gone before texts move: what is left to do is one join of the texts with the written spans."""
    before = set(_written(spark))
    report = substrings.removal_report(docs)
    assert len(set(_written(spark)) - before) == 1
    assert report._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1


def test_pieces(docs, empty):
    got = pieces.encode_samples(docs, k=3).collect()
    assert all(r["round_trip"] for r in got) and all(math.isfinite(r["score"]) for r in got)
    by = defaultdict(set)
    for r in got:
        by[r["doc_id"]].add(tuple(r["ids"]))
    assert all(len(v) == 3 for d, v in by.items() if d in (1, 2, 67)) and by[61] == {()}
    back = {(r["doc_id"], r["sample"]): r["text"] for r in pieces.decode_ids(pieces.encode_samples(docs, k=1)).collect()}
    assert back[(66, 1)] == dict(texts())[66]
    assert pieces.encode_samples(empty).count() == 0


def test_samples_follow_the_lattice():
    p = pieces.pieces_of()
    first, prob = Counter(), {}
    for lo in range(0, 3000, 500):
        for rs in pieces.batch_samples(p, ["abe"] * 500, list(range(lo, lo + 500)), 4):
            first[tuple(rs[0][0])] += 1
            assert len({tuple(r[0]) for r in rs}) == len(rs) and all(a[2] >= b[2] for a, b in zip(rs, rs[1:], strict=False))
            prob |= {tuple(r[0]): math.exp(r[1]) for r in rs}
    for x, q in prob.items():
        assert abs(first[x] / 3000 - q) < 0.02


def test_rollups(spark, docs, empty, tmp_path):
    counted = rollups.with_tokens(docs).cache()
    whole = [tuple(r) for r in rollups.sums(rollups.inserts(counted)).select("source", "lang", "version", "n_docs", "n_tokens").collect()]
    book = rollups.TokenRollup(spark, str(tmp_path / "book"))
    assert book.totals().count() == 0
    assert book.commit("a", rollups.inserts(counted)) and not book.commit("a", rollups.inserts(counted))
    same(book.totals(), whole)
    src0 = counted.where("source = 'src0'")
    book.commit("b", rollups.revisions(src0, src0.withColumn("n_tokens", src0.n_tokens + 1)))
    book.commit("c", rollups.deletes(counted.where("source = 'src3'")))
    totals = {r["source"]: r for r in book.totals().where("lang = 'en'").collect()}
    assert "src3" not in totals
    assert sum(r["n_tokens"] for r in counted.collect() if r["doc_id"] == 61) == 0 and rollups.with_tokens(empty).count() == 0


def test_pipeline_stages(spark, docs):
    import corpus_pipeline as cp

    d = docs.select("doc_id", "text", "lang", "source", "n_chars")
    for _, f in cp.STAGES[:-1]:
        out = f(spark, d, "")
        assert out.columns == d.columns
        d = out.cache()
    assert cp.STAGES[-1][1](spark, d, "").where("NOT round_trip").isEmpty()


def jaccard(a, b):
    x, y = (set(simhash.shingle_hashes(t.encode(), 5).tolist()) for t in (a, b))
    return len(x & y) / len(x | y)


def test_near_copies_with_a_shared_passage_all_meet(spark):
    rng = random.Random(12)
    word = lambda: f"{rng.choice(WORDS)}{rng.randint(0, 5000)}"
    passage, out = [word() for _ in range(300)], []
    for i in range(150):
        own = [word() for _ in range(110)]
        near = list(own)
        for k in range(5, 110, 18):
            near[k] = word()
        out += [(2 * i, " ".join(passage + own)), (2 * i + 1, " ".join(passage + near))]
    assert all(0.8 <= jaccard(out[2 * i][1], out[2 * i + 1][1]) < 0.87 for i in range(150))
    many = sum(jaccard(out[0][1], t) >= 0.8 for _, t in out)
    assert many == 2
    left = {r["doc_id"] for r in simhash.keep_one(spark.createDataFrame(out, "doc_id long, text string").repartition(6)).collect()}
    assert left == set(range(0, 300, 2))


def test_texts_below_the_similarity_stay(spark):
    rng = random.Random(13)
    word = lambda: f"{rng.choice(WORDS)}{rng.randint(0, 5000)}"
    out = []
    for i in range(60):
        own = [word() for _ in range(200)]
        other = list(own)
        for k in range(4, 200, 33):
            other[k] = word()
        out += [(2 * i, " ".join(own)), (2 * i + 1, " ".join(other))]
    assert all(0.7 <= jaccard(out[2 * i][1], out[2 * i + 1][1]) < 0.8 for i in range(60))
    assert simhash.keep_one(spark.createDataFrame(out, "doc_id long, text string")).count() == 120


def test_keep_one_by_group_not_by_id(spark):
    rng = random.Random(14)
    a, b, c, d = (prose(rng, 80) for _ in range(4))
    out = [(None, a, 1), (None, b, 1), (None, a, 1), (7, c, 1), (7, d, 1), (7, d, 2), (8, d, 1), (None, c, 1)]
    got = [(r["doc_id"], r["text"]) for r in simhash.keep_one(spark.createDataFrame(out, "doc_id long, text string, n int").repartition(3)).collect()]
    assert sorted(got, key=str) == sorted([(None, a), (None, b), (7, c), (7, d)], key=str)


def test_pipeline_removes_passages_wherever_they_lie(spark, docs, empty):
    import corpus_pipeline as cp

    rng = random.Random(15)
    passages = [[prose(rng, 30) for _ in range(5)] for _ in range(40)]
    out = [(i, "\n".join([prose(rng, 9) for _ in range(i % 4)] + passages[i % 40] + [prose(rng, 9) for _ in range(i % 3)])) for i in range(80)]
    single = prose(rng, 60)
    out += [(100 + i, prose(rng, 9) + "\n" + single + "\n\n" + prose(rng, 9)) for i in range(3)]
    out += [(200, "a b\n\nc d\na b\n\nc d"), (None, "a b\n\nc d\nlast"), (201, "a b\n\n\nc d"), (202, None), (203, ""), (204, "x y\nx y\nx y")]
    got = cp.drop_lines(spark, spark.createDataFrame(out, "doc_id long, text string").repartition(4), "")
    want = [r[:2] for r in runs_by_hand(out)]
    same(got, want)
    left = dict(want)
    # Nearly all lines of a passage go, whatever surrounds it; at a cut that only one of the texts has, one may stay.
    assert sum(x not in left[40 + i] for i in range(40) for x in passages[i]) >= 190 and all(x in left[i] for i in range(40) for x in passages[i])
    assert all(single in left[100 + i] for i in range(3))
    assert cp.drop_lines(spark, docs, "").columns == docs.columns and cp.drop_lines(spark, empty, "").count() == 0


def test_masking_keeps_to_its_own_row(spark):
    out = [(1, "write to a.b@c.de now", 5), (1, "no personal data is found", 5), (None, "x@y.org", 5), (None, "nothing", 5), (2, None, 5), (2, "", 5), (1, "write to a.b@c.de now", 6)]
    got = pii.masked(spark.createDataFrame(out, "doc_id long, text string, _v int").repartition(3))
    same(got, [(1, "write to <email> now", 5), (1, "no personal data is found", 5), (None, "<email>", 5), (None, "nothing", 5), (2, None, 5), (2, "", 5), (1, "write to <email> now", 6)])


def test_candidates_meet_no_span_of_their_kind():
    rng = random.Random(31)
    for _ in range(300):
        t = "".join(rng.choice(["555-123-4567 ", "4111 1111 1111 1112 ", "+1 (555) 123-4567 ", "token=abcd1234efgh5678 ", "4111111111111111 ", "x "]) for _ in range(rng.randint(0, 30)))
        digits = sorted((s, e) for k, s, e, _, base in pii.find_spans(t) if k in (2, 3) and not base)
        fixed = [(s, e) for k, s, e in pii.base_spans(t) if k in (2, 3)]
        assert all(e <= a or b <= s for s, e in digits for a, b in fixed)


def test_a_very_long_text_goes_through_every_operator(spark):
    rng = random.Random(40)
    long = "\n".join(prose(rng, 12) for _ in range(12_000))
    d = spark.createDataFrame([(1, long, "en", "s", 1), (2, long[:700_000], "en", "s", 1), (3, "short text", "en", "s", 1)], "doc_id long, text string, lang string, source string, n_chars long")
    assert len(long) > 900_000
    assert pii.report(d).count() == mixing.report(d).count() == simhash.components(d).count() == quality.score_quality(d).count() == 3
    assert linededup.drop_repeated_runs(d).where("doc_id = 2 AND n_removed > 5000").count() == 1
    assert substrings.removal_report(d).where("doc_id = 2 AND n_removed = n_bytes").count() == 1
    assert pieces.encode_samples(d, k=1).where("round_trip").count() == 3


def test_vectors_of_other_lengths_stay_apart(spark):
    v = spark.createDataFrame([(0, [1, 2]), (1, [3, 4]), (2, [1, 2, 3]), (3, [5, 1, 1]), (4, [])], "vec_id long, v array<long>")
    same(mtree.top_inner(v, v.where("vec_id IN (0, 2, 4)"), 5), [(0, 1, 1, 11), (2, 1, 3, 10)])


def test_rollup_batches_end_in_the_true_totals(spark):
    from packrank.llm import queries

    d = "/root/testdata/sf0.001"
    want = Counter()
    for r in spark.read.parquet(f"{d}/documents.parquet").collect():
        for k, n in (("docs", 1), ("tokens", rollups.count_tokens(r["text"] or ""))):
            want[(r["source"], r["lang"], k)] += n
    got = queries.op10_token_counts(spark, d).collect()
    assert {(r["source"], r["lang"], k): r[f"n_{k}"] for r in got for k in ("docs", "tokens")} == dict(want)


def test_samples_come_without_replacement():
    """Inclusion: with the threshold given, each segmentation is in with its own chance, so the sum of 1 / inclusion over those in is the number of segmentations on average."""
    p = pieces.pieces_of()
    every, n, total = set(), 3000, 0.0
    for lo in range(0, n, 500):
        for rs in pieces.batch_samples(p, ["abe"] * 500, list(range(lo, lo + 500)), 3):
            every |= {tuple(r[0]) for r in rs}
            total += sum(1 / r[3] * math.exp(r[1]) for r in rs)
    assert abs(total / n - 1) < 0.05 and len(every) > 3
