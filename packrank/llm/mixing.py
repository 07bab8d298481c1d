"""Mixing sources to target weights.

Targets are filled by water level. Each source's documents lie in blocks of a keyed permutation (leading hex digits of an MD5), a source's quota is
a prefix of its permuted blocks, and a splitting tree halves the shards again and again, drawing how many of each source's blocks go left from the
multivariate hypergeometric law, so every shard gets its exact number of blocks. DataFrame functions only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD_CHAR, brought_back, durable, set_aside, text_of

WEIGHTS = (3, 1, 2)
#: A shard is written by so many tasks that each sorts about this many words (128 MB of text), as far as the session's number of shuffle partitions allows.
WORDS_IN_TASK = 20_000_000


def sized(docs: DataFrame, seed: int = 7, digits: int = 3) -> DataFrame:
    """Adds _size (words), _perm (keyed permutation) and _block (its first hex digits: 16 ** digits blocks a source)."""
    perm = F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.lit(f":{seed}")))
    return docs.withColumn("_size", F.regexp_count(text_of(), F.lit(f"{WORD_CHAR}+")).cast("long")).withColumn("_perm", perm).withColumn("_block", F.substring("_perm", 1, digits))


def targets(blocks: DataFrame, weights=WEIGHTS, share_num: int = 3, share_den: int = 2, cap: int = 2) -> DataFrame:
    """One row per source: source, source_size, target.

    The i-th source by code point (null last) weighs weights[i mod len]. ``share_num / share_den`` of all words are shared by weight; a source
    above ``cap`` times its size is cut there and the excess goes to the others, again by weight. Sorted by cap over weight, the capped
    ones are a prefix, so one running sum finds the level. Only per-source rows (a catalogue, not documents) meet in one task.
    """
    s = blocks.groupBy("source").agg(F.sum("words").alias("source_size"))
    one = Window.partitionBy(F.lit(1))
    s = s.withColumn("_i", F.row_number().over(one.orderBy(F.col("source").asc_nulls_last())) - 1)
    s = s.withColumn("_w", F.element_at(F.array(*(F.lit(x).cast("long") for x in weights)), (F.col("_i") % len(weights) + 1).cast("int")))
    s = s.withColumn("_cap", F.col("source_size") * cap).withColumn("_total", F.sum("source_size").over(one)).withColumn("_ws", F.sum("_w").over(one))
    prior = one.orderBy(F.col("_cap") / F.col("_w"), "_i").rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn("_left", (F.col("_total") * share_num) / F.lit(share_den) - F.coalesce(F.sum("_cap").over(prior), F.lit(0))).withColumn("_wleft", F.col("_ws") - F.coalesce(F.sum("_w").over(prior), F.lit(0)))
    s = s.withColumn("_full", F.col("_cap") <= F.col("_left") * F.col("_w") / F.col("_wleft"))
    used, gone = F.sum(F.when(F.col("_full"), F.col("_cap"))).over(one), F.sum(F.when(F.col("_full"), F.col("_w"))).over(one)
    level = ((F.col("_total") * share_num) / F.lit(share_den) - F.coalesce(used, F.lit(0))) * F.col("_w") / (F.col("_ws") - F.coalesce(gone, F.lit(0)))
    return s.select("source", "source_size", F.when(F.col("_full"), F.col("_cap").cast("double")).otherwise(level.cast("double")).alias("target"))


def drawn(d: DataFrame, weights=WEIGHTS) -> tuple[DataFrame, DataFrame]:
    """(sized documents with their block's quota, block table with quotas).

    The block table, at most 16 ** digits rows a source however many documents, goes to the documents, so texts stay where they are.

    A source whose target is f sizes and a rest gives f copies of each document and, by the permuted order, a prefix of whole blocks worth the rest.
    In the block at the edge, documents go on until the one that crosses the quota, taken if that ends nearer to it. The edge block holds
    16 ** -digits of a source, so its running sum is the only ordered step over documents.
    """
    blocks = durable(d.groupBy("source", "_block").agg(F.sum("_size").alias("words"), F.count("*").alias("docs")))
    t = targets(blocks, weights)
    w = Window.partitionBy("source").orderBy("_block")
    b = blocks.join(t.withColumnRenamed("source", "_src"), F.col("source").eqNullSafe(F.col("_src"))).drop("_src")
    b = b.withColumn("_before", F.sum("words").over(w) - F.col("words"))
    b = b.withColumn("_full", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("int"))
    b = b.withColumn("_rest", F.col("target") - F.col("_full") * F.col("source_size"))
    b = b.withColumn("_part", F.when(F.col("_before") + F.col("words") <= F.col("_rest"), 1).when(F.col("_before") >= F.col("_rest"), 0).otherwise(-1))
    b = durable(b)
    keyed = b.select(F.col("source").alias("_src"), F.col("_block").alias("_blk"), "source_size", "target", "_full", "_part", (F.col("_rest") - F.col("_before")).alias("_room"))
    j = d.join(F.broadcast(keyed), F.col("source").eqNullSafe(F.col("_src")) & (F.col("_block") == F.col("_blk"))).drop("_src", "_blk")
    return j, b


def with_copies(j: DataFrame) -> DataFrame:
    """What ``drawn`` gives, with _copies: how often the mix takes the document."""
    edge = Window.partitionBy("source", "_block").orderBy("_perm", "doc_id", "_size").rowsBetween(Window.unboundedPreceding, -1)
    inner = j.where("_part <> -1").withColumn("_copies", F.col("_full") + F.col("_part"))
    last = j.where("_part = -1").withColumn("_sum", F.coalesce(F.sum("_size").over(edge), F.lit(0)))
    take = (F.col("_sum") < F.col("_room")) & (2 * (F.col("_room") - F.col("_sum")) >= F.col("_size"))
    last = last.withColumn("_copies", F.col("_full") + take.cast("int")).drop("_sum")
    return inner.unionByName(last)


def _let(value, body):
    """``body`` of ``value``, which is worked out once."""
    return F.transform(F.array(value), body)[0]


def _draw(k, n, rest, u):
    """A hypergeometric draw as a column: of ``n`` drawn among ``rest`` items, how many are of a kind that has ``k``.

    Inverse distribution function at ``u``, outcomes taken from the mode upwards and then downwards; weights come from ratios of neighbours,
    so they neither overflow nor need factorials. Outcomes over 12 standard deviations off (mass under 1e-30) are not tried.
    """
    x_low, x_high = F.greatest(F.lit(0).cast("long"), n + k - rest), F.least(k, n)
    mode = F.least(x_high, F.greatest(x_low, F.floor((n + 1).cast("double") * (k + 1) / (rest + 2)).cast("long")))
    wide = F.ceil(12 * F.sqrt(F.greatest(n * (k.cast("double") / F.greatest(rest, F.lit(1).cast("long"))), F.lit(1.0)))).cast("long") + 20

    def body(b):
        ups = F.sequence(b["m"], F.least(x_high, b["m"] + b["w"]))
        downs = F.when(b["m"] - 1 >= F.greatest(x_low, b["m"] - b["w"]), F.sequence(b["m"] - 1, F.greatest(x_low, b["m"] - b["w"]), F.lit(-1).cast("long"))).otherwise(F.array().cast("array<bigint>"))
        up = lambda w, x: F.when(x == b["m"], F.lit(1.0)).otherwise(w * (k - x + 1) * (n - x + 1) / (x.cast("double") * (rest - k - n + x)))
        down = lambda w, x: w * (x + 1) * (rest - k - n + x + 1) / ((k - x).cast("double") * (n - x))
        zero = F.struct(F.lit(1.0).alias("w"), F.lit(0.0).alias("s"))
        mass = lambda xs, ratio: F.aggregate(xs, zero, lambda a, x: _let(ratio(a["w"], x), lambda w: F.struct(w.alias("w"), (a["s"] + w).alias("s"))), lambda a: a["s"])

        def find(cut):
            seek = lambda ratio: lambda a, x: _let(ratio(a["w"], x), lambda w: F.struct(w.alias("w"), (a["s"] + w).alias("s"), F.when((a["x"] < 0) & (a["s"] + w >= cut), x).otherwise(a["x"]).alias("x")))
            first = F.aggregate(ups, F.struct(F.lit(1.0).alias("w"), F.lit(0.0).alias("s"), F.lit(-1).cast("long").alias("x")), seek(up))
            last = _let(first, lambda f: F.aggregate(downs, F.struct(F.lit(1.0).alias("w"), f["s"].alias("s"), f["x"].alias("x")), seek(down), lambda a: a["x"]))
            return _let(last, lambda x: F.when(x < 0, b["m"]).otherwise(x))

        return _let((mass(ups, up) + mass(downs, down)) * u, find)

    return _let(F.struct(mode.alias("m"), wide.alias("w")), body)


def split_quotas(quotas: DataFrame, levels: int = 4, seed: int = 7) -> DataFrame:
    """(shard, source, n): how many of each source's drawn blocks each of 2 ** levels shards gets.

    ``quotas`` has source and n (blocks drawn). A tree node holds what its shards share; half of it, rounded down, goes left, and each source's part of that half
    is a hypergeometric draw given the draws for the sources before it, which together is the multivariate law. Nodes are rows.
    """
    cur = quotas.select(F.lit(0).alias("node"), "source", F.col("n").cast("long").alias("n"))
    for level in range(levels):
        folded = cur.groupBy("node").agg(F.sort_array(F.collect_list(F.struct(F.col("source").isNull().alias("z"), F.col("source").alias("source"), F.col("n").alias("n")))).alias("qs"))
        total = F.aggregate("qs", F.lit(0).cast("long"), lambda a, q: a + q["n"])
        folded = folded.withColumn("total", total).withColumn("u", F.transform("qs", lambda q: F.pmod(F.xxhash64(F.lit(seed), F.lit(level), F.col("node"), q["source"]), F.lit(1 << 52)) / float(1 << 52)))
        folded = folded.withColumn("qu", F.zip_with("qs", "u", lambda q, u: F.struct(q["source"].alias("source"), q["n"].alias("n"), u.alias("u"))))
        begin = F.struct(F.floor(F.col("total") / 2).cast("long").alias("want"), F.col("total").alias("rest"), F.array().cast("array<bigint>").alias("left"))

        def step(a, q):
            return _let(_draw(q["n"], a["want"], a["rest"], q["u"]), lambda x: F.struct((a["want"] - x).alias("want"), (a["rest"] - q["n"]).alias("rest"), F.concat(a["left"], F.array(x)).alias("left")))

        folded = folded.withColumn("left", F.aggregate("qu", begin, step, lambda a: a["left"]))
        pairs = folded.select("node", F.explode_outer(F.arrays_zip(F.col("qs").alias("q"), F.col("left").alias("l"))).alias("p"))
        cur = pairs.select(F.explode_outer(F.array(F.struct((F.col("node") * 2).alias("node"), F.col("p.l").alias("n")), F.struct((F.col("node") * 2 + 1).alias("node"), (F.col("p.q.n") - F.col("p.l")).alias("n")))).alias("c"), F.col("p.q.source").alias("source")).select("c.node", "source", "c.n")
        cur = durable(cur)  # sources times shards rows: each level is planned on its own
    return cur.withColumnRenamed("node", "shard")


def block_shards(blocks: DataFrame, levels: int = 4, seed: int = 7) -> DataFrame:
    """(source, _block, copy, shard): each source's permuted blocks, once for each copy drawn, dealt in turn to the shards' quotas."""
    copies = blocks.withColumn("_c", F.col("_full") + F.when(F.col("_part") != 0, 1).otherwise(0)).where("_c > 0").select("source", "_block", F.explode(F.sequence(F.lit(1), F.col("_c"))).alias("copy"))
    ranked = copies.withColumn("_r", F.row_number().over(Window.partitionBy("source").orderBy("copy", "_block")))
    q = split_quotas(ranked.groupBy("source").agg(F.count("*").alias("n")), levels, seed)
    q = q.withColumn("_hi", F.sum("n").over(Window.partitionBy("source").orderBy("shard"))).withColumn("_lo", F.col("_hi") - F.col("n"))
    q = q.groupBy("source").agg(F.collect_list(F.struct("_lo", "_hi", "shard")).alias("qs")).withColumnRenamed("source", "_s")
    j = ranked.join(q, F.col("source").eqNullSafe(F.col("_s")))
    return j.select("source", "_block", "copy", F.filter("qs", lambda x: (F.col("_r") > x["_lo"]) & (F.col("_r") <= x["_hi"]))[0]["shard"].alias("shard"))


def mix(docs: DataFrame, seed: int = 7, levels: int = 4, digits: int = 3, weights=WEIGHTS) -> DataFrame:
    """The mix itself: a row of ``docs`` for each copy taken, with ``mix_shard``, dealt by shard and shuffled within it.

    Null texts have size 0 and come along with their block at no cost. An empty table gives an empty mix.
    """
    j, b = drawn(sized(set_aside(docs, "doc_id", "source", "text"), seed, digits), weights)
    c = with_copies(j)
    where = block_shards(b, levels, seed).groupBy("source", "_block").agg(F.sort_array(F.collect_list(F.struct("copy", "shard"))).alias("_places"))
    where = where.select(F.col("source").alias("_src"), F.col("_block").alias("_blk"), "_places")
    rows = c.where("_copies > 0").join(F.broadcast(durable(where)), F.col("source").eqNullSafe(F.col("_src")) & (F.col("_block") == F.col("_blk")))
    rows = rows.withColumn("_p", F.explode(F.slice("_places", F.lit(1), F.col("_copies"))))
    order = F.xxhash64(F.lit(seed), F.col("_p.copy"), F.col("_perm"))
    taken = b.agg(F.sum(F.col("words") * (F.col("_full") + 1))).first()[0] or 0
    # Each shard and salt is a partition of its own: hashed, a few keys would meet in one task. No more partitions than the session shuffles into, unless shards alone are more.
    room = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) >> levels
    salts = max(1, min(room, -(-taken // (WORDS_IN_TASK << levels))))
    rows = rows.withColumn("_shard", F.col("_p.shard")).withColumn("_o", order)
    rows = rows.repartitionById(salts << levels, (F.col("_shard") * salts + F.pmod(F.col("_o"), F.lit(salts))).cast("int")).sortWithinPartitions("_o", "doc_id")
    return rows.select(*brought_back(docs, "doc_id", "source", "text"), F.col("_shard").alias("mix_shard"))


def report(docs: DataFrame, seed: int = 7, levels: int = 4, digits: int = 3, weights=WEIGHTS) -> DataFrame:
    """doc_id, size, source_size, target, taken and the shards of its copies."""
    slim = sized(docs.select("doc_id", "source", "text"), seed, digits).select("doc_id", "source", "_size", "_perm", "_block")
    j, b = drawn(durable(slim), weights)
    c = with_copies(j)
    where = block_shards(b, levels, seed).groupBy("source", "_block").agg(F.sort_array(F.collect_list(F.struct("copy", "shard"))).alias("_places"))
    where = where.select(F.col("source").alias("_src"), F.col("_block").alias("_blk"), "_places")
    j = c.join(where, F.col("source").eqNullSafe(F.col("_src")) & (F.col("_block") == F.col("_blk")), "left")
    shards = F.transform(F.slice("_places", F.lit(1), F.greatest(F.col("_copies"), F.lit(0))), lambda p: p["shard"])
    return j.select("doc_id", F.col("_size").alias("size"), "source_size", "target", (F.col("_copies") * F.col("_size")).cast("long").alias("taken"), F.when(F.col("_copies") > 0, shards).otherwise(F.array().cast("array<int>")).alias("shards"))


#: DuckDB: everything but the shards, from the same permutation.
OP1_SQL = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size, md5(coalesce(doc_id::VARCHAR, 'null') || ':7') AS perm FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source ASC NULLS LAST) - 1 AS i FROM d GROUP BY source),
w AS (SELECT *, [3, 1, 2][(i % 3 + 1)::INT]::BIGINT AS w, 2 * source_size AS cap, (sum(source_size) OVER ())::BIGINT AS total FROM s),
p AS (SELECT *, coalesce(sum(cap) OVER q, 0)::BIGINT AS c0, coalesce(sum(w) OVER q, 0)::BIGINT AS w0, (sum(w) OVER ())::BIGINT AS ws FROM w
      WINDOW q AS (ORDER BY cap::DOUBLE / w, i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
f AS (SELECT *, cap <= ((total * 3)::DOUBLE / 2 - c0) * w / (ws - w0) AS filled FROM p),
t AS (SELECT source, source_size, CASE WHEN filled THEN cap::DOUBLE ELSE ((total * 3)::DOUBLE / 2 - coalesce(sum(CASE WHEN filled THEN cap END) OVER (), 0)::DOUBLE) * w / (ws - coalesce(sum(CASE WHEN filled THEN w END) OVER (), 0)::DOUBLE) END AS target FROM f),
k AS (SELECT d.*, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN floor(t.target / t.source_size) ELSE 0 END AS full_copies FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
c AS (SELECT *, target - full_copies * source_size AS rest, coalesce(sum(size) OVER (PARTITION BY source ORDER BY perm, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
             sum(size) OVER (PARTITION BY source, substr(perm, 1, 3)) AS bsize, coalesce(sum(size) OVER (PARTITION BY source ORDER BY substr(perm, 1, 3) RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 0) AS through FROM k)
SELECT doc_id, size::BIGINT AS size, source_size, target,
       (size * (full_copies + CASE WHEN through <= rest THEN 1 WHEN through - bsize >= rest THEN 0 WHEN before < rest AND 2 * (rest - before) >= size THEN 1 ELSE 0 END))::BIGINT AS taken FROM c
"""
