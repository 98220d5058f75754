"""Sequences from the given tables, in a total order: chunks for every search, or whole strings (seq_id, body).

``load_sequences`` lays chunks out from sorted partitions, so a string of any length is never one row or one
task's; the adapters' own (seq_id, body) puts each string together and is for strings that fit in a row.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import wraps
from itertools import groupby

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from seqwave.functions.alphabet import DNA5, EVENTS, FLAGS, PRIORITY, QUARTILES, SEGMENTS, TEXT28, Alphabet


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def items(df: DataFrame, seq_id: Column, symbol: Column, *order: str) -> DataFrame:
    """seq_id, the columns of the order, symbol (one letter or more; null counts as none)."""
    return df.select(seq_id.cast("string").alias("seq_id"), *order, symbol.alias("symbol"))


def joined(rows: DataFrame) -> DataFrame:
    """Symbols of each sequence joined in their order; equal places are ordered by symbol."""
    keyed = rows.select("seq_id", F.struct(*rows.columns[1:]).alias("item"))
    return keyed.groupBy("seq_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list("item")), lambda x: x["symbol"]), "").alias("body"))


#: Rows of the adapters whose strings are made of many rows.
ORDERED: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def ordered(rows: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    """Keeps an adapter of ``items`` for ``load_sequences`` and makes it give whole strings."""
    ORDERED[rows.__name__] = rows
    return wraps(rows)(lambda spark, d: joined(rows(spark, d)))


@ordered
def event_log(spark, d):
    return items(read_table(spark, d, "events"), F.lit("all"), F.substring("event_type", 1, 1), "ts", "event_id")


@ordered
def event_user(spark, d):
    return items(read_table(spark, d, "events"), F.col("user_id"), F.substring("event_type", 1, 1), "ts", "event_id")


@ordered
def order_priority(spark, d):
    return items(read_table(spark, d, "orders"), F.col("o_orderstatus"), F.substring("o_orderpriority", 1, 1), "o_orderdate", "o_orderkey")


#: Letter of each (return flag, line status).
FLAG_LETTERS = {"AF": "A", "NF": "C", "RF": "G", "AO": "T", "NO": "X", "RO": "Y"}


def flag_letter() -> Column:
    both = F.concat("l_returnflag", "l_linestatus")
    out = F.lit(None).cast("string")
    for k, v in FLAG_LETTERS.items():
        out = F.when(both == k, v).otherwise(out)
    return out


@ordered
def line_flags(spark, d):
    return items(read_table(spark, d, "lineitem"), F.pmod("l_suppkey", F.lit(4)), flag_letter(), "l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


#: Vowels and y to A, other letters to C, G, T by index mod 3 (a is 0).
FOLD5_FROM = "abcdefghijklmnopqrstuvwxyz"
FOLD5_TO = "".join("A" if c in "aeiouy" else "CGT"[i % 3] for i, c in enumerate(FOLD5_FROM))


def fold5(text: Column) -> Column:
    return F.regexp_replace(F.translate(F.regexp_replace(F.lower(text), "(?s)[^a-z]", "N"), FOLD5_FROM, FOLD5_TO), "[^ACGTN]", "N")


def fold28(text: Column) -> Column:
    return TEXT28.fold(F.lower(text))


def doc_fold5(spark, d):
    return read_table(spark, d, "documents").select(F.col("doc_id").cast("string").alias("seq_id"), fold5(F.col("text")).alias("body"))


def doc_fold28(spark, d):
    return read_table(spark, d, "documents").select(F.col("doc_id").cast("string").alias("seq_id"), fold28(F.col("text")).alias("body"))


def page_html(spark, d):
    return read_table(spark, d, "pages").select(F.col("page_id").cast("string").alias("seq_id"), fold28(F.col("html")).alias("body"))


def chat_turn(spark, d):
    t = read_table(spark, d, "conversations")
    return t.select(F.concat_ws("/", "conv_id", "turn").alias("seq_id"), fold28(F.col("text")).alias("body"))


@ordered
def chat_dialogue(spark, d):
    return items(read_table(spark, d, "conversations"), F.col("conv_id"), fold28(F.col("text")), "turn")


@ordered
def segment(spark, d):
    return items(read_table(spark, d, "customer"), F.col("c_nationkey"), F.substring("c_mktsegment", 1, 1), "c_custkey")


def vec_symbols(spark, d):
    """Four letters by sign and size; the bound is the outer quartile of the given vectors."""
    letter = lambda x: F.when(x < -0.085, "a").when(x < 0, "b").when(x <= 0.085, "c").otherwise("d")
    t = read_table(spark, d, "embeddings")
    return t.select(F.col("vec_id").cast("string").alias("seq_id"), F.array_join(F.transform("embedding", letter), "").alias("body"))


def part_words(spark, d):
    return read_table(spark, d, "part").select(F.col("p_partkey").cast("string").alias("seq_id"), fold28(F.col("p_name")).alias("body"))


ADAPTERS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], Alphabet]] = {
    "event_log": (event_log, EVENTS),
    "event_user": (event_user, EVENTS),
    "order_priority": (order_priority, PRIORITY),
    "line_flags": (line_flags, FLAGS),
    "doc_fold5": (doc_fold5, DNA5),
    "doc_fold28": (doc_fold28, TEXT28),
    "page_html": (page_html, TEXT28),
    "chat_turn": (chat_turn, TEXT28),
    "chat_dialogue": (chat_dialogue, TEXT28),
    "segment": (segment, SEGMENTS),
    "vec_symbols": (vec_symbols, QUARTILES),
    "part_words": (part_words, TEXT28),
}


CHUNKS = "seq_id string, chunk_no long, start long, body string, halo string, seq_len long"


def halo_marked(chunks: DataFrame, length: int, halo: int) -> DataFrame:
    """The chunk length and the halo that every chunk has (or its string ends), noted on the column ``halo``."""
    return chunks.withColumn("halo", F.col("halo").alias("halo", metadata={"chunk_len": length, "halo": halo}))


def _cutter(length: int, halo: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for seq_id, body in zip(b.column("seq_id").to_pylist(), b.column("body").to_pylist(), strict=True):
                if body is None:
                    continue
                for no, at in enumerate(range(0, max(1, len(body)), length)):
                    row = (seq_id, no, at, body[at : at + length], body[at + length : at + length + halo], len(body))
                    yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, (pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()), strict=True)], names=[c.split()[0] for c in CHUNKS.split(", ")])

    return run


#: Strings up to this length are cut by expressions; cutting a longer one so would walk it again for every chunk.
SHORT = 1 << 20


def chunk(seqs: DataFrame, length: int, halo: int) -> DataFrame:
    """seq_id, chunk_no, start, body, halo, seq_len: pieces of ``length`` letters, with the next ``halo``.

    Every later step works on chunks, so one giant string is many rows.  An empty string has one chunk.
    Longer strings are cut in one pass each.
    """
    n = F.length("body")
    starts = F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0)), F.lit(length))
    short = seqs.where(n <= SHORT).select("seq_id", "body", n.cast("long").alias("seq_len"), F.posexplode(starts).alias("chunk_no", "start")).select(
        "seq_id", F.col("chunk_no").cast("long").alias("chunk_no"), F.col("start").cast("long").alias("start"),
        F.substring("body", F.col("start") + 1, F.lit(length)).alias("body"),
        F.substring("body", F.col("start") + 1 + length, F.lit(halo)).alias("halo"), "seq_len",
    )
    long = seqs.where(n > SHORT).select("seq_id", "body").mapInArrow(_cutter(length, halo), CHUNKS)
    return halo_marked(short.unionByName(long), length, halo)


def reaching(chunks: DataFrame, need: int) -> DataFrame:
    """The chunks with a halo of at least ``need`` letters, or up to their string's end.

    Chunks whose halo is long enough come back as they are; else every chunk hands the letters that are
    missing to the chunks before it, so that no answer across any number of borders is lost.
    """
    known = chunks.schema["halo"].metadata
    if need <= known.get("halo", -1):
        return chunks
    if "chunk_len" in known:
        length = known["chunk_len"]
    else:  # chunks of another origin say nothing about their halo: look
        behind = F.col("seq_len") - F.col("start") - F.length("body")
        seen = chunks.agg(F.max(F.length("body")).alias("length"), F.max(F.least(F.lit(need), behind) - F.length("halo")).alias("lack")).first()
        if not seen["lack"] or seen["lack"] <= 0:
            return chunks
        length = seen["length"]
    back = F.sequence(F.lit(1).cast("long"), F.least(F.lit(-(-need // length)).cast("long"), F.col("chunk_no")))
    own = chunks.select("seq_id", "chunk_no", "start", "seq_len", "body", F.lit(0).cast("long").alias("ahead"))
    lent = chunks.where("chunk_no > 0").select("seq_id", "chunk_no", "start", "seq_len", "body", F.explode(back).alias("ahead"))
    lent = lent.select(
        "seq_id", (F.col("chunk_no") - F.col("ahead")).alias("chunk_no"), F.lit(None).cast("long").alias("start"), "seq_len",
        F.substring("body", F.lit(1), (F.lit(need) - (F.col("ahead") - 1) * length).cast("int")).alias("body"), "ahead",
    )
    behind = F.array_join(F.transform(F.sort_array(F.collect_list(F.when(F.col("ahead") > 0, F.struct("ahead", "body")))), lambda x: x["body"]), "")
    made = own.unionByName(lent).groupBy("seq_id", "chunk_no").agg(F.max("start").alias("start"), F.max(F.when(F.col("ahead") == 0, F.col("body"))).alias("body"), behind.alias("halo"), F.max("seq_len").alias("seq_len"))
    return halo_marked(made.select("seq_id", "chunk_no", "start", "body", "halo", "seq_len"), length, need)


PARTS = "seq_id string, chunk_no long, behind boolean, at long, text string, seq_len long"


def _layer(length: int, halo: int):
    """Cuts sorted symbols at chunk borders in one pass, holding one batch."""
    back = -(-halo // length)

    def parts(seq_id: str | None, at: int, text: str) -> Iterator[tuple]:
        end, start = at + len(text), at
        while at < end:
            no = at // length
            part = text[at - start : (no + 1) * length - start]
            yield seq_id, no, False, at, part, None
            for k in range(1, min(back, no) + 1):
                reach = (no - k + 1) * length + halo - at
                if reach > 0:
                    yield seq_id, no - k, True, at, part[:reach], None
            at += len(part)

    def ended(seq_id: str | None, first: int, at: int, total: int) -> Iterator[tuple]:
        """The string's length for every chunk touched; a string without letters has chunk 0."""
        for no in range(first // length, (at - 1) // length + 1) if at > first else (0,):
            yield seq_id, no, False, no * length, "", max(total, at)

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        types = (pa.string(), pa.int64(), pa.bool_(), pa.int64(), pa.string(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=[c.split()[0] for c in PARTS.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now = None  # (seq_id, first, at, total) of the string under way
        for b in batches:
            out: list[tuple] = []
            row = 0
            names, symbols = b.column("seq_id").to_pylist(), b.column("symbol").to_pylist()
            for name, same in groupby(names):
                n = sum(1 for _ in same)
                if now is None or now[0] != name:
                    if now is not None:
                        out += ended(*now)
                    before = b.column("before")[row].as_py()
                    now = (name, before, before, b.column("total")[row].as_py())
                text = "".join(x for x in symbols[row : row + n] if x)
                out += parts(name, now[2], text)
                now = (name, now[1], now[2] + len(text), now[3])
                row += n
            if out:
                yield batch(out)
        if now is not None:
            yield batch(list(ended(*now)))

    return run


def lay_out(rows: DataFrame, length: int, halo: int, ranges: int | None = None) -> DataFrame:
    """The chunks of ``items``, as ``chunk(joined(rows), length, halo)`` gives them, without a whole string anywhere.

    Rows are dealt to ``ranges`` sorted ranges (as many as the session's shuffle partitions) and settled, so a
    recomputed range keeps its rows.  Only strings that go on over a range's border need to know what
    lies before: at most two for each range, which is what is broadcast.  Each range is cut in one pass; a
    second shuffle moves parts of chunks and halos, not rows.
    """
    from seqwave.plans.settling import settle

    ranges = ranges or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = rows.columns
    dealt = settle(rows.repartitionByRange(ranges, *keys).sortWithinPartitions(*keys).select("seq_id", "symbol", F.spark_partition_id().alias("part")))
    counted = dealt.groupBy("part", "seq_id").agg(F.sum(F.coalesce(F.length("symbol"), F.lit(0))).cast("long").alias("n"))
    whole = Window.partitionBy("seq_id")
    earlier = F.sum("n").over(whole.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    known = counted.select("part", F.col("seq_id").alias("name"), F.coalesce(earlier, F.lit(0)).alias("before"), F.sum("n").over(whole).alias("total"), F.count("*").over(whole).alias("parts"))
    known = known.where("parts > 1").select(F.col("part").alias("of"), "name", "before", "total")
    placed = dealt.join(F.broadcast(known), (F.col("part") == F.col("of")) & F.col("seq_id").eqNullSafe(F.col("name")), "left")
    zero = F.lit(0).cast("long")
    cut = placed.select("seq_id", "symbol", F.coalesce("before", zero).alias("before"), F.coalesce("total", zero).alias("total")).mapInArrow(_layer(length, halo), PARTS)
    text = lambda which: F.array_join(F.transform(F.sort_array(F.collect_list(F.when(which, F.struct("at", "text")))), lambda x: x["text"]), "")
    made = cut.groupBy("seq_id", "chunk_no").agg(text(~F.col("behind")).alias("body"), text(F.col("behind")).alias("halo"), F.max("seq_len").alias("seq_len"))
    return halo_marked(made.select("seq_id", "chunk_no", (F.col("chunk_no") * length).alias("start"), "body", "halo", "seq_len"), length, halo)


def load_sequences(spark: SparkSession, sf_dir: str, adapter: str, chunk_len: int = 65536, halo: int = 16384) -> DataFrame:
    if adapter in ORDERED:
        return lay_out(ORDERED[adapter](spark, sf_dir), chunk_len, halo)
    return chunk(ADAPTERS[adapter][0](spark, sf_dir), chunk_len, halo)


def substrings(chunks: DataFrame, places: list[tuple[str, str, int, int]]) -> dict[str, str]:
    """The text of each (name, seq_id, start, length), put together from the chunks it lies in.

    For cutting queries: a list of places that the caller holds.  Places outside their string come back
    short, or not at all.
    """
    if not places:
        return {}
    table = chunks.sparkSession.createDataFrame(places, "name string, of string, at long, m long")
    end, own = F.col("start") + F.length("body"), F.greatest("at", "start")
    met = chunks.where(F.col("seq_id").isin(sorted({p[1] for p in places}))).join(F.broadcast(table), (F.col("seq_id") == F.col("of")) & (F.col("at") < end) & (F.col("at") + F.col("m") > F.col("start")))
    part = F.substring("body", (own - F.col("start") + 1).cast("int"), (F.col("at") + F.col("m") - own).cast("int"))
    got = met.groupBy("name").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct(own.alias("own"), part.alias("text")))), lambda x: x["text"]), "").alias("q"))
    return {r["name"]: r["q"] for r in got.collect()}


def positions(df: DataFrame, order: list[str], ranges: int = 64) -> DataFrame:
    """Rows numbered 0, 1, ... in the order of ``order``, for one huge sequence.

    Rows are range-partitioned and sorted; counts of the ranges (a table of ``ranges`` rows) give each
    range its first number, and a window numbers rows within it.  The partition number is settled
    first, so a recomputed range keeps its rows.
    """
    from seqwave.plans.settling import settle

    from pyspark.sql import Window

    dealt = settle(df.repartitionByRange(ranges, *order).withColumn("__part", F.spark_partition_id()))
    counts = dealt.groupBy("__part").agg(F.count("*").alias("__k"))
    before = counts.select("__part", (F.sum("__k").over(Window.orderBy("__part")) - F.col("__k")).alias("__before"))
    inside = F.row_number().over(Window.partitionBy("__part").orderBy(*order)) - 1
    return dealt.withColumn("__r", inside).join(F.broadcast(before), "__part").withColumn("pos", F.col("__before") + F.col("__r")).drop("__part", "__before", "__r")


def chunk_positions(symbols: DataFrame, length: int, halo: int) -> DataFrame:
    """Chunks of sequences given as rows (seq_id, pos, symbol): no string is ever built whole.

    Letters of a halo go to two chunks.
    """
    own = symbols.select("seq_id", "symbol", "pos", F.floor(F.col("pos") / length).alias("chunk_no"), F.lit(0).alias("part"))
    back = F.sequence(F.lit(1), F.ceil(F.lit(halo / length)).cast("int"))
    lent = symbols.select("seq_id", "symbol", "pos", F.explode(F.transform(back, lambda k: F.floor(F.col("pos") / length) - k)).alias("chunk_no"), F.lit(1).alias("part"))
    lent = lent.where((F.col("chunk_no") >= 0) & (F.col("pos") < (F.col("chunk_no") + 1) * length + halo))
    text = lambda part: F.array_join(F.transform(F.sort_array(F.collect_list(F.when(F.col("part") == part, F.struct("pos", "symbol")))), lambda x: x["symbol"]), "")
    made = own.unionByName(lent).groupBy("seq_id", "chunk_no").agg(text(0).alias("body"), text(1).alias("halo"))
    size = symbols.groupBy("seq_id").agg((F.max("pos") + 1).alias("seq_len"))
    out = made.where("body <> ''").join(size, "seq_id").select("seq_id", F.col("chunk_no").cast("long").alias("chunk_no"), (F.col("chunk_no") * length).cast("long").alias("start"), "body", "halo", "seq_len")
    return halo_marked(out, length, halo)
