"""Mixing sources to target weights by a low-discrepancy schedule.

Sizes are words.  Sources in code-point order (null last) weigh 5, 2, 1, 5, ... and share
``budget`` times all words; a target stops at ``repeats`` times its source's size, and the excess is
shared again by weight until no target is above.

The mix is a row of slots.  Slot ``i`` takes the ``i``-th point of a low-discrepancy sequence (``golden``:
``frac((i + 1) * phi)``, or ``corput``: the van der Corput point of ``i + 1``) and goes to the source whose
stretch of the cumulative targets holds it.  The slots of a source are ranked, and rank ``r`` takes block
``r`` of the source's shuffled text, which is cut into blocks of ``block`` words (the last one shorter),
round and round.  There are as many slots as fill all targets, and what a source gets is what is drawn for
it: ``taken`` counts the words of the blocks at the drawn ranks, so a source misses its target by the
discrepancy of the sequence, a few blocks at any size of the mix, and so does every prefix of the mix.
Slots that a source could only fill beyond ``repeats`` rounds stay empty.

Ranks and running sums of a source are made in two levels (range of slots or hash range, then within
it), so a source with a third of all rows is no task of its own.  Defined cases: null or empty text
has size 0 and is never taken; null source is a source of its own; null ``doc_id`` and repeated rows
count row by row (``mix_documents`` gives repeated rows the other columns of one of them); an empty table
gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from itertools import accumulate

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from seqwave.llm.common import WORD, reached, settle

WEIGHTS = (5, 2, 1)
#: The fractional part of the golden ratio as 32 bits: points are exact integers, alike everywhere.
PHI32 = 2654435769
SOURCES_MOST = 100_000
GROUP = 1 << 16
BLOCK, REPEATS = 64, 2


def targets(sizes: list[int], budget: float = 1.5, repeats: int = 2) -> list[float]:
    """Target of each source (in code-point order) by sharing out what the capped ones leave."""
    weight = [float(WEIGHTS[i % len(WEIGHTS)]) for i in range(len(sizes))]
    cap = [float(repeats * n) for n in sizes]
    out = [0.0] * len(sizes)
    left, free = budget * sum(sizes), [i for i, n in enumerate(sizes) if n > 0]
    while free:
        total = sum(weight[i] for i in free)
        over = [i for i in free if left * weight[i] / total >= cap[i]]
        if not over:
            for i in free:
                out[i] = left * weight[i] / total
            break
        for i in over:
            out[i] = cap[i]
        left -= sum(cap[i] for i in over)
        free = [i for i in free if i not in set(over)]
    return out


def sized(docs: DataFrame) -> DataFrame:
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), size.alias("size"), F.xxhash64(F.col("doc_id").cast("long"), F.col("text")).alias("shuffle"))


def plan(sizes: DataFrame) -> list[dict]:
    """Per source: its words and target; a checked, bounded driver table."""
    rows = sizes.groupBy("source").agg(F.sum("size").alias("n")).limit(SOURCES_MOST + 1).collect()
    if len(rows) > SOURCES_MOST:
        raise ValueError(f"more than {SOURCES_MOST} sources; group them first")
    rows = sorted(((r["source"], int(r["n"])) for r in rows), key=lambda r: (r[0] is None, r[0] or ""))
    goal = targets([n for _, n in rows])
    return [{"source": s, "code": i, "n": n, "target": t} for i, ((s, n), t) in enumerate(zip(rows, goal, strict=True))]


def stretches(sources: list[dict], block: int) -> tuple[int, list[int]]:
    """How many slots fill all targets, and where each source's stretch of the 32-bit points ends."""
    want = [s["target"] * -(-s["n"] // block) / s["n"] if s["n"] else 0.0 for s in sources]
    run = list(accumulate(want))
    whole = run[-1] if run else 0.0
    return int(whole + 0.5), [int(x / whole * (1 << 32) + 0.5) if whole else 0 for x in run]


def point(slot: Column, points: str) -> Column:
    """The low-discrepancy point of a slot, as an integer below 2 ** 32."""
    i = slot + 1
    if points == "golden":
        return F.pmod(i * F.lit(PHI32), F.lit(1 << 32))
    if points == "corput":  # the bits of i, mirrored
        mask = (0x55555555, 0x33333333, 0x0F0F0F0F, 0x00FF00FF, 0x0000FFFF)
        x = F.pmod(i, F.lit(1 << 32))
        for k, m in enumerate(mask):
            x = F.shiftleft(x.bitwiseAND(F.lit(m).cast("long")), 1 << k).bitwiseOR(F.shiftright(x, 1 << k).bitwiseAND(F.lit(m).cast("long")))
        return x
    raise ValueError("points are golden or corput")


def schedule(spark: SparkSession, sources: list[dict], block: int, points: str = "golden") -> DataFrame:
    """slot, code, rank: which block (``rank`` modulo the source's blocks) of which source stands where."""
    total, edges = stretches(sources, block)
    code = F.least(reached(edges, point(F.col("id"), points)), F.lit(max(0, len(edges) - 1)))  # the first stretch whose end lies beyond the point
    drawn = spark.range(total).select(F.col("id").alias("slot"), code.cast("int").alias("code"), F.floor(F.col("id") / GROUP).alias("part"))
    counted = drawn.groupBy("code", "part").agg(F.count("*").alias("k"))
    before = counted.select("code", "part", (F.sum("k").over(Window.partitionBy("code").orderBy("part")) - F.col("k")).alias("before"))
    ranked = drawn.select("*", (F.row_number().over(Window.partitionBy("code", "part").orderBy("slot")) - 1).alias("r"))
    return ranked.join(before, ["code", "part"]).select("slot", "code", (F.col("r") + F.col("before")).alias("rank"))


def drawn_ranks(spark: SparkSession, sources: list[dict], block: int, points: str) -> dict[int, int]:
    """How many slots each source gets; a driver table of one row a source."""
    total, edges = stretches(sources, block)
    code = F.least(reached(edges, point(F.col("id"), points)), F.lit(max(0, len(edges) - 1))).cast("int")
    return {r["code"]: r["k"] for r in spark.range(total).groupBy(code.alias("code")).agg(F.count("*").alias("k")).collect()}


def placed(sizes: DataFrame, sources: list[dict]) -> DataFrame:
    """Every row with its start in its source's shuffled text (a two-level running sum)."""
    spark = sizes.sparkSession
    codes = F.broadcast(spark.createDataFrame([(s["code"], s["source"], s["n"], s["target"], s["drawn"]) for s in sources], "code int, key string, n long, target double, drawn long"))
    coded = sizes.join(codes, sizes["source"].eqNullSafe(codes["key"])).drop("key")
    ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-sizes.count() // 20_000))
    # the hash range is read off the top bits, so ranges are stretches of the shuffled order
    cell = F.floor((F.shiftrightunsigned("shuffle", 33) * F.lit(ranges)) / F.lit(1 << 31)).cast("long")
    coded = coded.withColumn("cell", cell).withColumn("pos", F.shiftrightunsigned("shuffle", 33))
    sums = coded.groupBy("code", "cell").agg(F.sum("size").alias("k"))
    before = sums.select("code", "cell", (F.sum("k").over(Window.partitionBy("code").orderBy("cell")) - F.col("k")).alias("before"))
    inside = Window.partitionBy("code", "cell").orderBy("pos", "shuffle", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    run = coded.withColumn("run", F.sum("size").over(inside) - F.col("size"))
    return run.join(before, ["code", "cell"]).withColumn("start", F.col("before") + F.col("run")).drop("before", "run", "pos")


def taken_rows(docs: DataFrame, block: int, points: str) -> tuple[DataFrame | None, list[dict]]:
    """Every row with its place, its source's figures, the rounds and words that the drawn ranks take of it,
    and how many slots they are.

    A source's drawn ranks are whole rounds of its blocks and the first blocks of one more.
    """
    spark = docs.sparkSession
    sizes = settle(sized(docs))
    sources = plan(sizes)
    if not sources:
        return None, sources
    got = drawn_ranks(spark, sources, block, points)
    for s in sources:
        s["drawn"] = min(got.get(s["code"], 0), REPEATS * -(-s["n"] // block))
    zero = F.lit(0).cast("long")
    at = placed(sizes, sources).withColumn("blocks", F.ceil(F.col("n") / block))
    at = at.withColumn("rounds", F.when(F.col("n") > 0, F.floor(F.col("drawn") / F.col("blocks"))).otherwise(zero))
    at = at.withColumn("more", F.when(F.col("n") > 0, F.pmod("drawn", "blocks")).otherwise(zero))
    first, last = F.floor(F.col("start") / block), F.floor((F.col("start") + F.col("size") - 1) / block)
    part = F.greatest(zero, F.least(F.col("size"), F.col("more") * block - F.col("start")))
    own = F.when(F.col("size") > 0, F.col("rounds") * (last - first + 1) + F.greatest(zero, F.least(last + 1, F.col("more")) - first)).otherwise(zero)
    return settle(at.withColumns({"part": part, "taken": F.col("rounds") * F.col("size") + part, "slots": own, "first": first})), sources


def mix(docs: DataFrame, block: int = BLOCK, points: str = "golden") -> DataFrame:
    """doc_id, size, source_size, target, taken (words of the row that the mix takes, repeats counted),
    first_slot (where the row first stands in the mix; null if it is not taken), slots (how many hold words of it)."""
    rows, sources = taken_rows(docs, block, points)
    if rows is None:
        return docs.sparkSession.createDataFrame([], "doc_id long, size long, source_size long, target double, taken long, first_slot long, slots long")
    slots = schedule(docs.sparkSession, sources, block, points).select("code", F.col("rank").alias("first"), F.col("slot").alias("first_slot"))
    # a row of no words or beyond the drawn ranks asks for rank -1, which no source has
    asked = rows.withColumn("first", F.when(F.col("taken") > 0, F.col("first")).otherwise(F.lit(-1)))
    return asked.join(slots, ["code", "first"], "left").select("doc_id", "size", F.col("n").alias("source_size"), "target", "taken", "first_slot", "slots")


def mix_documents(docs: DataFrame, block: int = BLOCK, points: str = "golden") -> DataFrame:
    """The mixed documents in the order of the mix, columns as given: a row for each time a document is taken.

    A document stands at the slot of its first word in each round.  A source's last round ends inside one
    document, whose text is cut to the words taken (joined by single spaces); ``n_chars``, if there is such
    a column, follows the text.  Texts are shuffled twice: to the slots of their document, and to their
    stretch of the mix.
    """
    rows, sources = taken_rows(docs, block, points)
    if rows is None:
        return docs
    spark, mark = docs.sparkSession, "__mix_"
    total, _ = stretches(sources, block)
    rounds = F.concat(
        F.transform(F.sequence(F.lit(0).cast("long"), F.col("rounds")), lambda t: F.struct(t.alias("t"), F.when(t < F.col("rounds"), F.col("size")).otherwise(F.col("part")).alias("words")))
    )
    stands = rows.where("taken > 0").select("doc_id", "shuffle", "code", "size", "blocks", "first", F.explode(rounds).alias("x")).where("x.words > 0")
    stands = stands.select("doc_id", "shuffle", "code", "size", (F.col("x.t") * F.col("blocks") + F.col("first")).alias("rank"), F.col("x.words").alias("words"))
    slots = schedule(spark, sources, block, points)
    found = stands.join(slots, ["code", "rank"]).groupBy("doc_id", "shuffle").agg(F.max("size").alias("size"), F.collect_list(F.struct("slot", "words")).alias("stands"))  # REPEATS for each repeated row
    found = found.select(F.col("doc_id").alias(f"{mark}id"), F.col("shuffle").alias(f"{mark}hash"), F.col("size").alias(f"{mark}size"), F.col("stands").alias(f"{mark}stands"))
    again = settle(rows.groupBy("doc_id", "shuffle").count().where("count > 1").select(F.col("shuffle").alias(f"{mark}key")).distinct())
    keyed = docs.withColumn(f"{mark}key", F.xxhash64(F.col("doc_id").cast("long"), F.col("text")))
    if not again.isEmpty():
        twice = keyed.join(again, f"{mark}key", "left_semi").dropDuplicates(["doc_id", "text"])
        keyed = keyed.join(again, f"{mark}key", "left_anti").unionByName(twice)
    same = (F.col(f"{mark}key") == F.col(f"{mark}hash")) & F.col("doc_id").cast("long").eqNullSafe(F.col(f"{mark}id"))
    out = keyed.join(found, same).withColumn(f"{mark}at", F.explode(f"{mark}stands"))
    words = F.regexp_extract_all("text", F.lit(WORD), F.lit(0))
    cut = F.array_join(F.slice(words, 1, F.col(f"{mark}at.words").cast("int")), " ")
    out = out.withColumn("text", F.when(F.col(f"{mark}at.words") >= F.col(f"{mark}size"), F.col("text")).otherwise(cut))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    stretch = F.floor(F.col(f"{mark}at.slot") * parts / max(1, total)).cast("int")
    return out.repartitionById(parts, stretch).sortWithinPartitions(F.col(f"{mark}at.slot"), f"{mark}hash").select(*docs.columns)
