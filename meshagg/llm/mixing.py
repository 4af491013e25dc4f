"""Mixing sources to target weights: fixed-length blocks of words, slots drawn through pseudorandom index permutations. JVM only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meshagg.llm.shared import PRIME, SPREAD, materialise, running_offset, table, word_count

#: Weights of the sources in code-point order, repeating; no source is taken more than CAP times over.
WEIGHTS, CAP = (5, 2, 1), 3
BLOCK, SHARD, ROUNDS, ROWS_A_BUCKET = 256, 4096, 16, 2048


def _scramble(a: Column, b: Column) -> Column:
    y = (F.pmod(a, F.lit(PRIME)) * SPREAD + F.pmod(b, F.lit(PRIME)) * 12345 + 7) % PRIME
    return ((y * y + y) % PRIME * 48271 + 11) % PRIME


def permuted(index: Column, size: Column, key: Column) -> Column:
    """A pseudorandom permutation of 0 .. size - 1 at ``index``: in each round a value and its mirror image swap or not, by one bit that both share."""

    def turn(x, r):
        mirror = F.pmod(_scramble(key, r) % size - x, size)
        swap = F.shiftright(_scramble(F.greatest(x, mirror) * 2 + 1, key * 31 + r), 15).bitwiseAND(1) == 1
        return F.when(swap, mirror).otherwise(x)

    return F.coalesce(F.aggregate(F.sequence(F.lit(1).cast("long"), F.lit(ROUNDS).cast("long")), index.cast("long"), turn), F.lit(0).cast("long"))  # never null, so that a join on it needs no filter that computes it twice


def source_targets(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP) -> DataFrame:
    """``(source, nth, source_size, target)``; a row a source.

    Targets share all sizes by weight, stop at ``cap`` times the source, and what is left over is shared again. With
    sources in the order of cap * size / weight, the share per weight, were all before a source full, is largest where it is true.
    """
    own = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    every = Window.orderBy(F.col("source").asc_nulls_last())
    own = own.withColumn("nth", (F.row_number().over(every) - 1).cast("long"))
    own = own.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (F.col("nth") % len(weights) + 1).cast("int")).cast("long"))
    own = own.withColumn("ratio", cap * F.col("source_size") / F.col("weight"))
    line = Window.orderBy("ratio", "nth")
    own = own.withColumn("full", F.coalesce(F.sum(cap * F.col("source_size")).over(line.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    own = own.withColumn("open", F.sum("weight").over(line.rowsBetween(0, Window.unboundedFollowing)))
    own = own.withColumn("total", F.sum("source_size").over(line.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    own = own.withColumn("level", (F.col("total") - F.col("full")) / F.col("open"))
    own = own.withColumn("share", F.max("level").over(line.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    return own.select("source", "nth", "source_size", F.least(cap * F.col("source_size").cast("double"), F.col("share") * F.col("weight")).alias("target"))


def _slot_counts(targets: DataFrame, block: int) -> DataFrame:
    """``(nth, want, blocks, rest, slots, base, all)``: slots that each source gets in the whole mix; ``base`` counts those of earlier sources."""
    size = F.col("source_size")
    plan = targets.where("source_size > 0 and target > 0").withColumn("want", F.floor(F.col("target") + 0.5).cast("long"))
    plan = plan.withColumn("blocks", F.ceil(size / block).cast("long")).withColumn("rounds", F.floor(F.col("want") / size).cast("long"))
    plan = plan.withColumn("rest", F.col("want") - F.col("rounds") * size)
    plan = plan.withColumn("slots", F.col("rounds") * F.col("blocks") + F.ceil(F.col("rest") / block).cast("long")).where("slots > 0")
    line = Window.orderBy("nth")  # a row a source
    plan = plan.withColumn("base", F.coalesce(F.sum("slots").over(line.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return plan.withColumn("all", F.sum("slots").over(line.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).select("nth", "blocks", "rest", "slots", "base", "all")


def _runs(rows: DataFrame, total: str, length: int) -> DataFrame:
    """Each row once per ``length`` of ``total``, as ``run``, dealt over a fixed number of tasks: few narrow rows that become many would be coalesced into one."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.withColumn("run", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col(total) - 1) / length)))).repartition(parts, "nth", "run")


def draw_counts(plan: DataFrame, shard: int = SHARD) -> DataFrame:
    """``(shard, nth, n, first, before)``: how many blocks an output shard draws from each source.

    The draw is multinomial given that every source meets its target: the places of the mix are dealt to the sources' slots
    by one permutation, and counted by shard. ``first`` numbers the slots of a source through the shards, ``before`` those
    of a shard through its sources.
    """
    one = _runs(plan, "slots", shard).withColumn("slot", F.explode(F.sequence(F.col("run") * shard, F.least((F.col("run") + 1) * shard, F.col("slots")) - 1)))
    place = permuted(F.col("base") + F.col("slot"), F.col("all"), F.lit(5).cast("long"))
    own = one.select("nth", F.floor(place / shard).alias("shard")).groupBy("shard", "nth").agg(F.count("*").alias("n"))
    so_far = lambda w: F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return own.select("shard", "nth", "n", so_far(Window.partitionBy("nth").orderBy("shard")).alias("first"), so_far(Window.partitionBy("shard").orderBy("nth")).alias("before"))


def draw_slots(targets: DataFrame, block: int = BLOCK, shard: int = SHARD) -> DataFrame:
    """``(nth, slot, epoch, at, words, shard, place)``: which block of a source each slot takes, and where the mix puts it.

    Shards draw their counts; a source's slots run through the shards and through its blocks once an epoch, each epoch
    through another permutation. A last slot takes the words still missing. Within a shard the slots are permuted again.
    """
    plan = materialise(_slot_counts(targets, block), "plan")
    counts = materialise(draw_counts(plan, shard), "counts")
    parts = int(targets.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    held = F.least(F.lit(shard).cast("long"), F.col("all") - F.col("shard") * shard)
    runs = counts.join(plan, "nth").withColumn("held", held).repartition(parts, "nth", "shard")
    one = runs.withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1))).withColumn("slot", F.col("first") + F.col("i"))
    one = one.withColumn("epoch", F.floor(F.col("slot") / F.col("blocks")).cast("long"))
    one = one.withColumn("at", permuted(F.col("slot") % F.col("blocks"), F.col("blocks"), F.col("nth") * 8 + F.col("epoch")))
    one = one.withColumn("words", F.when((F.col("slot") == F.col("slots") - 1) & (F.col("rest") > 0), (F.col("rest") - 1) % block + 1).otherwise(block).cast("long"))
    one = one.withColumn("place", F.col("shard") * shard + permuted(F.col("before") + F.col("i"), F.col("held"), F.col("shard") + 11))
    return one.select("nth", "slot", "epoch", "at", "words", "shard", "place")


def mix_sources(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP, block: int = BLOCK, shard: int = SHARD) -> tuple[DataFrame, DataFrame]:
    """(one row per document, the ranges taken).

    The first has ``(doc_id, size, source_size, target, taken)``: words of the document and of its source (null text: 0;
    null is a source too), the source's target, and the words of the document that the mix takes, repeats counted. The
    second has ``(doc_id, epoch, lo, hi, shard, place)``: words lo .. hi - 1 taken for one slot. Documents without words
    are never taken; an empty table gives no rows; ``doc_id`` must be unique and not null; other columns are ignored.
    A source's documents are laid out in one order that depends on doc_id alone; running sums are taken over buckets, so
    a hot source is dealt over many tasks. Blocks and slots meet in an equi-join by (source, block), keys of at most a
    few rows each. A document in the last, short block of a partial epoch can cost its source up to one block of words.
    """
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), word_count(F.col("text").cast("string")).alias("size"))
    own = materialise(own, "sizes")
    targets = materialise(source_targets(own, weights, cap), "targets")
    named = targets.withColumnRenamed("source", "_source")
    own = own.join(named, F.col("source").eqNullSafe(F.col("_source"))).select("doc_id", "size", "nth", "source_size", "target")
    laid = materialise(running_offset(own, "doc_id", "size", "lo", ["nth"], ROWS_A_BUCKET), "layout")
    last = F.floor((F.col("lo") + F.col("size") - 1) / block)
    piece = laid.where("size > 0").select("doc_id", "nth", "lo", "size", F.explode(F.sequence(F.floor(F.col("lo") / block), last)).alias("at"))
    piece = piece.select("doc_id", "nth", "at", "lo", F.greatest(F.col("lo") - F.col("at") * block, F.lit(0)).alias("begin"), F.least(F.col("lo") + F.col("size") - F.col("at") * block, F.lit(block)).alias("end"))
    slots = draw_slots(targets, block, shard).hint("merge")  # slots grow with the data, however small a planner takes them for
    taken = piece.join(slots, ["nth", "at"]).withColumn("end", F.least("end", "words")).where("begin < end")
    shift = F.col("at") * block - F.col("lo")
    taken = taken.select("doc_id", "epoch", (F.col("begin") + shift).alias("lo"), (F.col("end") + shift).alias("hi"), "shard", "place")
    sums = taken.groupBy("doc_id").agg(F.sum(F.col("hi") - F.col("lo")).alias("taken"))
    out = laid.join(sums, "doc_id", "left").select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))
    return out, taken


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mix as rows with the columns of ``docs``: what a document gives to a slot, in the order of output shard and place.

    A shard's rows lie together and in order, so a reader that takes the rows as they are stored reads the mix block by
    block. A document taken whole by one slot keeps its text as it is; a part is joined by single spaces. ``n_chars`` is
    counted anew. Words of a document are split once, however many slots take some.
    """
    _, taken = mix_sources(docs, **options)
    part = taken.groupBy("doc_id").agg(F.collect_list(F.struct("shard", "place", "lo", "hi")).alias("_parts"))
    words = F.filter(F.split("text", r"[\x20\x09-\x0D]+"), lambda w: w != "")
    rows = docs.join(part, "doc_id").withColumn("_words", words)
    cut = lambda p: F.array_join(F.slice(F.col("_words"), (p["lo"] + 1).cast("int"), (p["hi"] - p["lo"]).cast("int")), " ")
    own = F.transform("_parts", lambda p: F.struct(p["shard"].alias("shard"), p["place"].alias("place"), p["lo"].alias("lo"), F.when(F.size("_words") == p["hi"] - p["lo"], F.col("text")).otherwise(cut(p)).alias("text")))
    rows = rows.withColumn("_piece", F.explode(own)).withColumn("text", F.col("_piece.text"))
    if "n_chars" in docs.columns:
        rows = rows.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    rows = rows.select(*docs.columns, F.col("_piece.shard").alias("_shard"), F.col("_piece.place").alias("_place"), F.col("_piece.lo").alias("_lo"))
    return rows.repartition("_shard").sortWithinPartitions("_shard", "_place", "_lo").select(*docs.columns)


def op4_mixed_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents"))[0]


def _scramble_sql(a: str, b: str) -> str:
    mod = lambda x: f"((({x})::BIGINT % {PRIME} + {PRIME}) % {PRIME})"
    y = f"(({mod(a)} * {SPREAD} + {mod(b)} * 12345 + 7) % {PRIME})"
    return f"((({y} * {y} + {y}) % {PRIME} * 48271 + 11) % {PRIME})"


def mix_sql(docs: str = "documents") -> str:
    turns = []
    for r in range(1, ROUNDS + 1):
        mirror = f"((({_scramble_sql('key', str(r))} % blocks - x) % blocks + blocks) % blocks)"
        turns.append(f"m{r} AS (SELECT *, {mirror} AS mirror FROM x{r - 1}), x{r} AS (SELECT * EXCLUDE (x, mirror), CASE WHEN (({_scramble_sql('greatest(x, mirror) * 2 + 1', f'key * 31 + {r}')}) >> 15) & 1 = 1 THEN mirror ELSE x END AS x FROM m{r})")
    weight = "CASE nth % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END"
    spread = f"((doc_id % {PRIME} + {PRIME}) % {PRIME} * {SPREAD} % {PRIME} % greatest(1, least(65536, (n + {ROWS_A_BUCKET - 1}) // {ROWS_A_BUCKET})))"
    return rf"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size, count(*) OVER () AS n FROM {docs}),
s0 AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1 AS nth FROM d GROUP BY source),
s1 AS (SELECT *, {weight} AS w, {CAP} * source_size / ({weight}) AS ratio FROM s0),
s2 AS (SELECT *, (sum(source_size) OVER () - coalesce(sum({CAP} * source_size) OVER (ORDER BY ratio, nth ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(w) OVER (ORDER BY ratio, nth ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM s1),
s3 AS (SELECT *, least({CAP} * source_size::DOUBLE, max(level) OVER () * w) AS target FROM s2),
p0 AS (SELECT *, floor(target + 0.5)::BIGINT AS want, (source_size + {BLOCK - 1}) // {BLOCK} AS blocks FROM s3 WHERE source_size > 0 AND target > 0),
p1 AS (SELECT *, want // source_size AS rounds, want % source_size AS rest FROM p0),
p2 AS (SELECT *, rounds * blocks + (rest + {BLOCK - 1}) // {BLOCK} AS slots FROM p1),
t0 AS (SELECT nth, slots, rest, blocks, unnest(range(slots)) AS slot FROM p2),
x0 AS (SELECT nth, slot, blocks, CASE WHEN slot = slots - 1 AND rest > 0 THEN (rest - 1) % {BLOCK} + 1 ELSE {BLOCK} END AS words, nth * 8 + slot // blocks AS key, slot % blocks AS x FROM t0),
{", ".join(turns)},
l AS (SELECT d.doc_id, d.size, s3.nth, s3.source_size, s3.target, coalesce(sum(d.size) OVER (PARTITION BY s3.nth ORDER BY {spread}, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS lo FROM d JOIN s3 ON d.source IS NOT DISTINCT FROM s3.source),
k AS (SELECT *, unnest(range(lo // {BLOCK}, (lo + size - 1) // {BLOCK} + 1)) AS at FROM l WHERE size > 0),
h AS (SELECT k.doc_id, sum(greatest(0, least(least(k.lo + k.size - k.at * {BLOCK}, {BLOCK}), x.words) - greatest(k.lo - k.at * {BLOCK}, 0))) AS taken FROM k JOIN x{ROUNDS} x ON x.nth = k.nth AND x.x = k.at GROUP BY k.doc_id)
SELECT l.doc_id, l.size, l.source_size, l.target, coalesce(h.taken, 0)::BIGINT AS taken FROM l LEFT JOIN h USING (doc_id)
"""


SQL = mix_sql()
