"""Registered queries of the methods, variants, baselines and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqwave.functions import editing, vectors
from seqwave.functions.alphabet import EVENTS, FLAGS, PRIORITY, QUARTILES, SEGMENTS, Alphabet
from seqwave.operators import baselines, cost, knn
from seqwave.operators.index import BoxIndex, build_index, build_index_expr, chunk_windows, slide, windows
from seqwave.operators.range_search import candidate_regions, piece_bounds, range_search, regions, candidate_cells
from seqwave.plans.pieces import Query, partition_query
from seqwave.plans.registry import query
from seqwave.sources import adapters as src

# ---- SQL of the sequences (DuckDB) ---------------------------------------------------------------
SEQ = {
    "event_log": "SELECT 'all' AS seq_id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS body FROM events",
    "event_user": "SELECT CAST(user_id AS VARCHAR) AS seq_id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS body FROM events GROUP BY user_id",
    "order_priority": "SELECT o_orderstatus AS seq_id, string_agg(substr(o_orderpriority, 1, 1), '' ORDER BY o_orderdate, o_orderkey) AS body FROM orders GROUP BY o_orderstatus",
    "line_flags": "SELECT CAST(l_suppkey % 4 AS VARCHAR) AS seq_id, string_agg(CASE l_returnflag || l_linestatus WHEN 'AF' THEN 'A' WHEN 'NF' THEN 'C' WHEN 'RF' THEN 'G' WHEN 'AO' THEN 'T' WHEN 'NO' THEN 'X' WHEN 'RO' THEN 'Y' END, '' ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS body FROM lineitem GROUP BY l_suppkey % 4",
    "segment": "SELECT CAST(c_nationkey AS VARCHAR) AS seq_id, string_agg(substr(c_mktsegment, 1, 1), '' ORDER BY c_custkey) AS body FROM customer GROUP BY c_nationkey",
    "vec_symbols": "SELECT CAST(vec_id AS VARCHAR) AS seq_id, array_to_string(list_transform(embedding, lambda x: CASE WHEN CAST(x AS DOUBLE) < -0.085 THEN 'a' WHEN x < 0 THEN 'b' WHEN CAST(x AS DOUBLE) <= 0.085 THEN 'c' ELSE 'd' END), '') AS body FROM embeddings",
    "part_words": "SELECT CAST(p_partkey AS VARCHAR) AS seq_id, regexp_replace(lower(p_name), '[^# a-z]', '#', 'gs') AS body FROM part",
    "doc_fold5": f"SELECT CAST(doc_id AS VARCHAR) AS seq_id, regexp_replace(translate(regexp_replace(lower(text), '[^a-z]', 'N', 'gs'), '{src.FOLD5_FROM}', '{src.FOLD5_TO}'), '[^ACGTN]', 'N', 'g') AS body FROM documents",
    "doc_fold28": "SELECT CAST(doc_id AS VARCHAR) AS seq_id, regexp_replace(lower(text), '[^# a-z]', '#', 'gs') AS body FROM documents",
    "page_html": "SELECT CAST(page_id AS VARCHAR) AS seq_id, regexp_replace(lower(html), '[^# a-z]', '#', 'gs') AS body FROM pages",
    "chat_turn": "SELECT conv_id || '/' || turn AS seq_id, regexp_replace(lower(text), '[^# a-z]', '#', 'gs') AS body FROM conversations",
    "chat_dialogue": "SELECT CAST(conv_id AS VARCHAR) AS seq_id, string_agg(regexp_replace(lower(text), '[^# a-z]', '#', 'gs'), '' ORDER BY turn) AS body FROM conversations GROUP BY conv_id",
}
LETTERS = {"event_log": EVENTS, "event_user": EVENTS, "order_priority": PRIORITY, "line_flags": FLAGS, "segment": SEGMENTS, "vec_symbols": QUARTILES}


def cnt(x: str, c: str) -> str:
    return f"(length({x}) - length(replace({x}, '{c}', '')))"


def joined_counts(x: str, letters: str, sign: str = "") -> str:
    return " || ',' || ".join(f"({cnt(x, c)})" for c in letters)


def text_of(v) -> F.Column:
    """A vector as text: lists compare alike in both engines."""
    return F.array_join(F.transform(v, lambda x: x.cast("string")), ",")


# ---- sequences -----------------------------------------------------------------------------------
for _name in SEQ:
    def _seq(spark: SparkSession, d: str, name=_name) -> DataFrame:
        return src.ADAPTERS[name][0](spark, d).select("seq_id", F.length("body").cast("long").alias("n"), F.md5("body").alias("digest"))

    query(f"seq_{_name}", f"SELECT seq_id, CAST(length(body) AS BIGINT) AS n, md5(body) AS digest FROM ({SEQ[_name]})")(_seq)


@query("seq_chunks", f"""WITH s AS ({SEQ['line_flags']}), c AS (SELECT seq_id, body, unnest(range(0, length(body), 4096)) AS start FROM s)
SELECT seq_id, CAST(start // 4096 AS BIGINT) AS chunk_no, CAST(start AS BIGINT) AS start, md5(substr(body, start + 1, 4096)) AS body_digest, md5(substr(body, start + 4097, 512)) AS halo_digest, CAST(length(body) AS BIGINT) AS seq_len FROM c""")
def seq_chunks(spark, d):
    c = src.load_sequences(spark, d, "line_flags", 4096, 512)
    return c.select("seq_id", "chunk_no", "start", F.md5("body").alias("body_digest"), F.md5("halo").alias("halo_digest"), "seq_len")


@query("seq_dialogue_chunks", f"""WITH s AS ({SEQ['chat_dialogue']}), c AS (SELECT seq_id, body, unnest(range(0, length(body), 200)) AS start FROM s)
SELECT seq_id, CAST(start // 200 AS BIGINT) AS chunk_no, md5(substr(body, start + 1, 200)) AS body_digest, md5(substr(body, start + 201, 500)) AS halo_digest, CAST(length(body) AS BIGINT) AS seq_len FROM c""")
def seq_dialogue_chunks(spark, d):
    """Turns of many letters each, laid out over borders of chunks and halos."""
    c = src.load_sequences(spark, d, "chat_dialogue", 200, 500)
    return c.select("seq_id", "chunk_no", F.md5("body").alias("body_digest"), F.md5("halo").alias("halo_digest"), "seq_len")


@query("seq_positions_chunks", f"""WITH s AS ({SEQ['event_log']}), c AS (SELECT seq_id, body, unnest(range(0, length(body), 1024)) AS start FROM s)
SELECT seq_id, CAST(start // 1024 AS BIGINT) AS chunk_no, md5(substr(body, start + 1, 1024)) AS body_digest, md5(substr(body, start + 1025, 1500)) AS halo_digest FROM c""")
def seq_positions_chunks(spark, d):
    """The event log as chunks without ever building the whole string."""
    at = src.positions(src.read_table(spark, d, "events").select("ts", "event_id", F.substring("event_type", 1, 1).alias("symbol")), ["ts", "event_id"])
    c = src.chunk_positions(at.select(F.lit("all").alias("seq_id"), "pos", "symbol"), 1024, 1500)
    return c.select("seq_id", "chunk_no", F.md5("body").alias("body_digest"), F.md5("halo").alias("halo_digest"))


@query("symbol_table", " UNION ALL ".join(
    f"SELECT '{n}' AS data, seq_id, letter, CAST(length(body) - length(replace(body, letter, '')) AS BIGINT) AS n FROM ({SEQ[n]}), (SELECT unnest(string_split('{','.join(LETTERS[n].letters)}', ',')) AS letter)"
    for n in ("event_log", "order_priority", "line_flags")))
def symbol_table(spark, d):
    """Letter counts of every data set (workload W0)."""
    out = None
    for name in ("event_log", "order_priority", "line_flags"):
        f, alphabet = src.ADAPTERS[name]
        rows = f(spark, d).select(F.lit(name).alias("data"), "seq_id", "body", F.explode(F.lit(list(alphabet.letters))).alias("letter"))
        rows = rows.select("data", "seq_id", "letter", (F.length("body") - F.length(F.replace("body", "letter", F.lit("")))).cast("long").alias("n"))
        out = rows if out is None else out.unionByName(rows)
    return out


# ---- vectors and distances over neighbours in id order -------------------------------------------
VEC = f"WITH s AS (SELECT CAST(seq_id AS BIGINT) AS id, body FROM ({SEQ['vec_symbols']})), p AS (SELECT a.id, a.body AS x, b.body AS y FROM s a JOIN s b ON b.id = a.id + 1)"


def pairs(spark: SparkSession, d: str) -> DataFrame:
    """Each vector string beside the next one's (an equi-join on the id)."""
    s = src.vec_symbols(spark, d).select(F.col("seq_id").cast("long").alias("id"), "body")
    return s.select("id", F.col("body").alias("x")).join(s.select((F.col("id") - 1).alias("id"), F.col("body").alias("y")), "id")


def pos_sql(xs: list[str], ys: list[str]) -> str:
    return "(" + " + ".join(f"greatest(({x}) - ({y}), 0)" for x, y in zip(xs, ys, strict=True)) + ")"


Q = QUARTILES.letters


def vec_sql(x: str) -> list[str]:
    return [cnt(x, c) for c in Q]


def half_sql(x: str, side: int, n: int = 64, at: int = 1) -> list[str]:
    return [cnt(f"substr({x}, {at + side * n // 2}, {n // 2})", c) for c in Q]


def diff_sql(x: str, n: int = 64, at: int = 1) -> list[str]:
    return [f"{a} - {b}" for a, b in zip(half_sql(x, 0, n, at), half_sql(x, 1, n, at), strict=True)]


def fd1_sql(x: str, y: str) -> str:
    return f"greatest({pos_sql(vec_sql(x), vec_sql(y))}, {pos_sql(vec_sql(y), vec_sql(x))})"


def fd2_sql(x: str, y: str) -> str:
    p, n = pos_sql(vec_sql(x) + diff_sql(x), vec_sql(y) + diff_sql(y)), pos_sql(vec_sql(y) + diff_sql(y), vec_sql(x) + diff_sql(x))
    return f"greatest(2 * abs({p} - {n}), {p} + {n}) / 4.0"


A = QUARTILES


@query("edit_distance", f"{VEC} SELECT id, CAST(levenshtein(x, y) AS INT) AS distance FROM p")
def edit_distance(spark, d):
    return pairs(spark, d).select("id", editing.edit_distance(F.col("x"), F.col("y")).alias("distance"))


@query("edit_distance_bounded", f"{VEC} SELECT id, CAST(CASE WHEN levenshtein(x, y) <= 36 THEN levenshtein(x, y) ELSE -1 END AS INT) AS distance FROM p")
def edit_distance_bounded(spark, d):
    return pairs(spark, d).select("id", editing.edit_distance_bounded(F.col("x"), F.col("y"), 36).alias("distance"))


@query("edit_script")
def edit_script(spark, d):
    s = editing.edit_script()("x", "y")
    return pairs(spark, d).withColumn("s", s).select("id", "s.top", "s.ops", "s.bottom", "s.cost")


@query("weighted_edit", f"{VEC} SELECT id, CAST(levenshtein(x, y) AS DOUBLE) AS cost FROM p")
def weighted_edit(spark, d):
    return pairs(spark, d).select("id", editing.weighted_edit_distance()("x", "y").alias("cost"))


@query("weighted_edit_pairs")
def weighted_edit_pairs(spark, d):
    """Neighbouring levels are cheaper to replace than distant ones."""
    near = {(x, y): 0.5 * abs(Q.index(x) - Q.index(y)) for x in Q for y in Q}
    return pairs(spark, d).select("id", editing.weighted_edit_distance(1.0, 1.0, near)("x", "y").alias("cost"))


@query("global_align", f"{VEC} SELECT id, CAST(-levenshtein(x, y) AS DOUBLE) AS score FROM p")
def global_align(spark, d):
    return pairs(spark, d).withColumn("s", editing.global_alignment()("x", "y")).select("id", "s.score")


@query("local_align")
def local_align(spark, d):
    return pairs(spark, d).withColumn("s", editing.local_alignment()("x", "y")).select("id", "s.*")


@query("affine_align")
def affine_align(spark, d):
    return pairs(spark, d).select("id", editing.affine_gap_alignment()("x", "y").alias("score"))


@query("freq_vector", f"SELECT seq_id, {joined_counts('body', EVENTS.letters)} AS f, CAST(length(body) AS INT) AS total FROM ({SEQ['event_user']})")
def freq_vector(spark, d):
    f = vectors.freq_vector(F.col("body"), EVENTS)
    return src.event_user(spark, d).select("seq_id", text_of(f).alias("f"), vectors.freq_total(f).alias("total"))


@query("fd1_pairs", f"{VEC} SELECT id, CAST({fd1_sql('x', 'y')} AS INT) AS fd1 FROM p")
def fd1_pairs(spark, d):
    return pairs(spark, d).select("id", vectors.fd1(vectors.freq_vector(F.col("x"), A), vectors.freq_vector(F.col("y"), A)).alias("fd1"))


@query("fd1_sql_function", f"{VEC} SELECT id, CAST({fd1_sql('x', 'y')} AS INT) AS fd1, CAST({fd2_sql('x', 'y')} AS DOUBLE) AS fd2 FROM p")
def fd1_sql_function(spark, d):
    vectors.register_sql(spark)
    w = pairs(spark, d).select("id", vectors.wavelet2(F.col("x"), A).alias("x"), vectors.wavelet2(F.col("y"), A).alias("y"))
    return w.select("id", F.expr("sw_fd1(x.a, y.a)").alias("fd1"), F.expr("sw_fd2(x.a, x.b, y.a, y.b)").alias("fd2"))


@query("fd1_sparse", f"{VEC} SELECT id, CAST({fd1_sql('x', 'y')} AS INT) AS fd1 FROM p")
def fd1_sparse(spark, d):
    return pairs(spark, d).select("id", vectors.sparse_fd1(vectors.sparse_counts(F.col("x")), vectors.sparse_counts(F.col("y"))).alias("fd1"))


@query("fd2_pairs", f"{VEC} SELECT id, CAST({fd2_sql('x', 'y')} AS DOUBLE) AS fd2 FROM p")
def fd2_pairs(spark, d):
    return pairs(spark, d).select("id", vectors.fd2(vectors.wavelet2(F.col("x"), A), vectors.wavelet2(F.col("y"), A)).alias("fd2"))


def _four(x: str) -> list[str]:
    return vec_sql(x) + diff_sql(x) + diff_sql(x, 32) + diff_sql(x, 32, 33)


@query("fd4_pairs", f"{VEC} SELECT id, round(({pos_sql(_four('x'), _four('y'))} + {pos_sql(_four('y'), _four('x'))}) / 11.0, 6) AS fd4 FROM p")
def fd4_pairs(spark, d):
    four = lambda c: vectors.coefficients4(F.col(c), A)
    return pairs(spark, d).select("id", F.round(vectors.fd_multi(four("x"), four("y"), 4), 6).alias("fd4"))


@query("fd_max_pairs", f"{VEC} SELECT id, CAST(greatest({fd1_sql('x', 'y')}, {fd2_sql('x', 'y')}) AS DOUBLE) AS fd, CAST(ceil(greatest({fd1_sql('x', 'y')}, {fd2_sql('x', 'y')})) AS BIGINT) AS whole, CAST(levenshtein(x, y) AS INT) AS ed, greatest({fd1_sql('x', 'y')}, {fd2_sql('x', 'y')}) <= levenshtein(x, y) AS sound FROM p")
def fd_max_pairs(spark, d):
    w = pairs(spark, d).withColumn("fd", vectors.fd(vectors.wavelet2(F.col("x"), A), vectors.wavelet2(F.col("y"), A)))
    return w.select("id", "fd", F.ceil("fd").alias("whole"), F.levenshtein("x", "y").alias("ed"), (F.col("fd") <= F.levenshtein("x", "y")).alias("sound"))


@query("fd_tightness", f"{VEC}, t AS (SELECT {fd1_sql('x', 'y')} AS fd1, levenshtein(x, y) AS ed FROM p) SELECT count(*) AS pairs, count(*) FILTER (WHERE fd1 = ed) AS equal, round(avg(fd1 / ed), 6) AS mean_ratio FROM t WHERE ed > 0")
def fd_tightness(spark, d):
    t = pairs(spark, d).select(vectors.fd1(vectors.freq_vector(F.col("x"), A), vectors.freq_vector(F.col("y"), A)).alias("fd1"), F.levenshtein("x", "y").alias("ed")).where("ed > 0")
    return t.agg(F.count("*").alias("pairs"), F.count_if(F.col("fd1") == F.col("ed")).alias("equal"), F.round(F.avg(F.col("fd1") / F.col("ed")), 6).alias("mean_ratio"))


@query("fd1_filter", f"{VEC} SELECT id FROM p WHERE {fd1_sql('x', 'y')} <= 6")
def fd1_filter(spark, d):
    bound = vectors.fd1(vectors.freq_vector(F.col("x"), A), vectors.freq_vector(F.col("y"), A))
    return pairs(spark, d).where(~vectors.can_prune(F.lit(6), bound)).select("id")


@query("neighbor_windows", f"""WITH s AS ({SEQ['event_log']}), w AS (SELECT unnest(range(0, length(body) - 63)) AS start, body FROM s)
SELECT CAST(start AS BIGINT) AS start, CAST(substr(body, start + 1, 1) <> substr(body, start + 65, 1) AS BOOLEAN) AS neighbor FROM w WHERE start < length(body) - 64""")
def neighbor_windows(spark, d):
    """Windows one letter apart are equal or neighbours: one replacement leads from one to the other."""
    both = slide(src.load_sequences(spark, d, "event_log", 1024, 64), 65)  # two windows share all but a letter each
    counts = lambda at: vectors.freq_vector(F.substring("piece", at, 64), EVENTS)
    return both.select("start", vectors.is_neighbor(counts(1), counts(2)).alias("neighbor"))


@query("fd1_triangle", f"""WITH s AS (SELECT CAST(seq_id AS BIGINT) AS id, body FROM ({SEQ['vec_symbols']})),
t AS (SELECT {fd1_sql('a.body', 'c.body')} AS far, {fd1_sql('a.body', 'b.body')} AS one, {fd1_sql('b.body', 'c.body')} AS two FROM s a JOIN s b ON b.id = a.id + 1 JOIN s c ON c.id = a.id + 2)
SELECT count(*) AS triples, CAST(sum(far) AS BIGINT) AS far, CAST(sum(one + two) AS BIGINT) AS round_about, count(*) FILTER (WHERE far > one + two) AS violations FROM t""")
def fd1_triangle(spark, d):
    """The count distance is a metric: no three consecutive strings violate the triangle inequality."""
    s = src.vec_symbols(spark, d).select(F.col("seq_id").cast("long").alias("id"), vectors.freq_vector(F.col("body"), A).alias("v"))
    t = s.join(s.select((F.col("id") - 1).alias("id"), F.col("v").alias("v1")), "id").join(s.select((F.col("id") - 2).alias("id"), F.col("v").alias("v2")), "id")
    t = t.select(vectors.fd1(F.col("v"), F.col("v2")).alias("far"), (vectors.fd1(F.col("v"), F.col("v1")) + vectors.fd1(F.col("v1"), F.col("v2"))).alias("way"))
    return t.agg(F.count("*").alias("triples"), F.sum("far").alias("far"), F.sum("way").alias("round_about"), F.count_if(F.col("far") > F.col("way")).alias("violations"))


def _join_sql(parts: list[str]) -> str:
    return " || ',' || ".join(f"({p})" for p in parts)


@query("wavelet2", f"{VEC} SELECT id, {_join_sql(vec_sql('x'))} AS a, {_join_sql(diff_sql('x'))} AS b FROM p")
def wavelet2(spark, d):
    w = pairs(spark, d).select("id", vectors.wavelet2(F.col("x"), A).alias("w"))
    return w.select("id", text_of(F.col("w.a")).alias("a"), text_of(F.col("w.b")).alias("b"))


@query("wavelet_level", f"{VEC}, b AS (SELECT id, CAST(k AS INT) AS block, substr(x, 8 * k + 1, 8) AS x FROM p, range(0, 8) t(k)) SELECT id, block, {_join_sql(vec_sql('x'))} AS a, {_join_sql(diff_sql('x', 8))} AS b FROM b")
def wavelet_level(spark, d):
    w = pairs(spark, d).select("id", F.posexplode(vectors.wavelet_level(F.col("x"), 3, A)).alias("block", "w"))
    return w.select("id", "block", text_of(F.col("w.a")).alias("a"), text_of(F.col("w.b")).alias("b"))


@query("coef4", f"{VEC} SELECT id, {_join_sql(diff_sql('x', 32))} AS third, {_join_sql(diff_sql('x', 32, 33))} AS fourth FROM p")
def coef4(spark, d):
    w = pairs(spark, d).select("id", vectors.coefficients4(F.col("x"), A).alias("w"))
    return w.select("id", text_of(F.col("w")[2]).alias("third"), text_of(F.col("w")[3]).alias("fourth"))


@query("wavelet_roundtrip", f"{VEC} SELECT id, {_join_sql(half_sql('x', 0))} AS l, {_join_sql(half_sql('x', 1))} AS r FROM p")
def wavelet_roundtrip(spark, d):
    w = pairs(spark, d).select("id", vectors.wavelet2(F.col("x"), A).alias("w")).select("id", vectors.inverse_step(F.col("w.a"), F.col("w.b")).alias("h"))
    return w.select("id", text_of(F.col("h")[0]).alias("l"), text_of(F.col("h")[1]).alias("r"))


# ---- index ---------------------------------------------------------------------------------------
def index_of(spark: SparkSession, d: str, name: str = "event_log", min_exp: int = 5, levels: int = 2, capacity: int = 64, coefs: int = 2, chunk_len: int = 4096, halo: int = 512) -> BoxIndex:
    return build_index(src.load_sequences(spark, d, name, chunk_len, halo), src.ADAPTERS[name][1], min_exp, levels, capacity, coefs, chunk_len)


def boxes_sql(name: str, exps: list[int], capacity: int, coefs: int, letters: str, extra: str = "") -> str:
    out = []
    for e in exps:
        w = 1 << e
        a = [cnt(f"substr(body, start + 1, {w})", c) for c in letters]
        b = [f"{cnt(f'substr(body, start + 1, {w // 2})', c)} - {cnt(f'substr(body, start + 1 + {w // 2}, {w // 2})', c)}" for c in letters]
        vals = {"a": a, "b": b}
        inner = ", ".join(f"{x} AS {v}_{i}" for v in "ab"[:coefs] for i, x in enumerate(vals[v]))
        agg = ", ".join(f"CAST({f}({v}_{i}) AS INT) AS {v}_{s}_{i}" for v in "ab"[:coefs] for s, f in (("lo", "min"), ("hi", "max")) for i in range(len(letters)))
        out.append(
            f"SELECT CAST({e} AS INT) AS level, CAST({w} AS INT) AS w, seq_id, CAST(start // {capacity} AS BIGINT) AS box_no, CAST(min(start) AS BIGINT) AS start_lo, CAST(max(start) AS BIGINT) AS start_hi, CAST(max(n) AS BIGINT) AS seq_len, {agg} "
            f"FROM (SELECT seq_id, n, start, {inner} FROM (SELECT seq_id, length(body) AS n, body, unnest(range(0, length(body) - {w} + 1)) AS start FROM ({SEQ[name]}) WHERE length(body) >= {w})) GROUP BY seq_id, start // {capacity}"
        )
    return " UNION ALL ".join(out)


@query("window_vectors", f"SELECT seq_id, CAST(start AS BIGINT) AS start, {joined_counts('substr(body, start + 1, 64)', EVENTS.letters)} AS a FROM (SELECT seq_id, body, unnest(range(0, length(body) - 63)) AS start FROM ({SEQ['event_log']}))")
def window_vectors(spark, d):
    return chunk_windows(src.load_sequences(spark, d, "event_log", 1024, 63), 64, EVENTS).select("seq_id", "start", text_of(F.col("a")).alias("a"))


@query("boxes_level", boxes_sql("event_log", [6], 64, 1, EVENTS.letters))
def boxes_level(spark, d):
    return build_index_expr(src.load_sequences(spark, d, "event_log", 1024, 63), EVENTS, 6, 1, 64, 1)


@query("index_all_levels", boxes_sql("order_priority", [5, 6, 7], 64, 2, PRIORITY.letters))
def index_all_levels(spark, d):
    return index_of(spark, d, "order_priority", 5, 3).boxes


@query("index_short_strings", boxes_sql("event_user", [6], 16, 1, EVENTS.letters))
def index_short_strings(spark, d):
    return index_of(spark, d, "event_user", 6, 1, 16, 1).boxes


@query("index_row", f"SELECT seq_id, count(*) AS boxes FROM ({boxes_sql('line_flags', [6], 256, 1, FLAGS.letters)}) GROUP BY seq_id")
def index_row(spark, d):
    return index_of(spark, d, "line_flags", 5, 2, 256, 1).row(6).groupBy("seq_id").agg(F.count("*").alias("boxes"))


@query("index_column", f"SELECT level, count(*) AS boxes FROM ({boxes_sql('line_flags', [5, 6], 256, 1, FLAGS.letters)}) WHERE seq_id = '2' GROUP BY level")
def index_column(spark, d):
    return index_of(spark, d, "line_flags", 5, 2, 256, 1).column("2").groupBy("level").agg(F.count("*").alias("boxes"))


@query("index_append", boxes_sql("order_priority", [5, 6], 64, 1, PRIORITY.letters))
def index_append(spark, d):
    """Strings added one status at a time: the same boxes as one build."""
    seqs = src.order_priority(spark, d)
    part = lambda s: src.chunk(seqs.where(F.col("seq_id") == s), 4096, 512)
    first = build_index(part("F"), PRIORITY, 5, 2, 64, 1, 4096)
    return first.append_sequences(part("O")).append_sequences(part("P")).boxes


@query("index_extend", boxes_sql("order_priority", [5, 6], 64, 1, PRIORITY.letters))
def index_extend(spark, d):
    """Strings grown at the end: the same boxes as a build of the whole."""
    seqs = src.order_priority(spark, d)
    cut = F.floor(F.length("body") * 0.7).cast("int")
    first = build_index(src.chunk(seqs.select("seq_id", F.substring("body", F.lit(1), cut).alias("body")), 1024, 128), PRIORITY, 5, 2, 64, 1, 1024)
    return first.extend_sequences(seqs.select("seq_id", F.substring("body", cut + 1, F.length("body")).alias("body"))).boxes


@query("index_size", " UNION ALL ".join(
    f"SELECT CAST({c} AS INT) AS capacity, CAST({k} AS INT) AS coefs, CAST(sum(CAST(ceil((length(body) - 63) / {c}.0) AS BIGINT) * ({2 * k * 6 * 4 + 4})) AS BIGINT) AS index_bytes, CAST(sum(length(body)) AS BIGINT) AS data_bytes FROM ({SEQ['line_flags']}) WHERE length(body) >= 64"
    for c in (16, 64, 256, 1024) for k in (1, 2)))
def index_size(spark, d):
    """Raw index bytes against letters, by capacity and coefficients (workload W6)."""
    out = None
    for c in (16, 64, 256, 1024):
        for k in (1, 2):
            one = index_of(spark, d, "line_flags", 6, 1, c, k).size_bytes().select(F.lit(c).alias("capacity"), F.lit(k).alias("coefs"), F.col("index_bytes").cast("long").alias("index_bytes"), F.col("data_bytes").cast("long").alias("data_bytes"))
            out = one if out is None else out.unionByName(one)
    return out


def _volume_sql(name: str, e: int, c: int, letters: str) -> str:
    v = " * ".join(f"(a_hi_{i} - a_lo_{i} + 1.0)" for i in range(len(letters)))
    return f"SELECT CAST({e} AS INT) AS level, CAST({c} AS INT) AS capacity, count(*) AS boxes, round(avg({v}), 4) AS avg_volume, round(avg(log10({v})), 6) AS avg_log10 FROM ({boxes_sql(name, [e], c, 1, letters)})"


@query("box_volume", " UNION ALL ".join(_volume_sql("event_log", e, c, EVENTS.letters) for e in (5, 6, 7) for c in (16, 64)))
def box_volume(spark, d):
    """Average box volume by window length and capacity (workload W5)."""
    out = None
    for c in (16, 64):
        one = index_of(spark, d, "event_log", 5, 3, c, 1).avg_volume().select("level", F.lit(c).alias("capacity"), "boxes", F.round("avg_volume", 4).alias("avg_volume"), F.round("avg_log10", 6).alias("avg_log10"))
        out = one if out is None else out.unionByName(one)
    return out


@query("super_boxes", f"SELECT level, seq_id, CAST(box_no // 16 AS BIGINT) AS super_no, min(a_lo_0) AS a_lo_0, max(a_hi_0) AS a_hi_0, min(start_lo) AS start_lo, max(start_hi) AS start_hi FROM ({boxes_sql('event_log', [5, 6], 64, 1, EVENTS.letters)}) GROUP BY level, seq_id, box_no // 16")
def super_boxes(spark, d):
    return index_of(spark, d, coefs=1).super_boxes(16).select("level", "seq_id", "super_no", "a_lo_0", "a_hi_0", "start_lo", "start_hi")


# ---- queries: cut from the data, with edits ------------------------------------------------------
#: (id, sequence, start, length, edits at (offset, letter; empty: deleted), radius)
CUTS = {
    "event_log": (("plain", "all", 100, 96, (), 2), ("edited", "all", 400, 80, ((20, "c"), (50, "")), 4), ("head", "all", 0, 70, (), 6), ("brief", "all", 300, 24, (), 3)),
    "order_priority": (("o1", "O", 40, 128, ((64, "1"),), 5), ("f1", "F", 10, 72, (), 3)),
    "line_flags": (("self", "1", 200, 128, ((5, "A"), (90, "")), 6), ("cross", "0", 700, 64, (), 4)),
    "event_user": (("u", "1", 5, 40, (), 8),),
    "segment": (("s", "3", 2, 24, (), 4),),
    "vec_symbols": (("v", "7", 4, 48, (), 16),),
}


def edited(q: str, edits) -> str:
    for at, letter in sorted(edits, reverse=True):
        q = q[:at] + letter + q[at + 1 :]
    return q


def cut_queries(spark: SparkSession, d: str, name: str, k: int | None = None, ids=None) -> list[Query]:
    wanted = [c for c in CUTS[name] if ids is None or c[0] in ids]
    texts = src.substrings(src.load_sequences(spark, d, name, 4096, 0), [c[:4] for c in wanted])
    # as in the SQL: a string that is too short gives no query
    return [Query(qid, edited(texts[qid], edits), None if k else r, k) for qid, _, _, n, edits, r in wanted if len(texts.get(qid, "")) == n]


def cuts_sql(name: str, ids=None) -> str:
    parts = []
    for qid, seq_id, start, n, edits, r in CUTS[name]:
        if ids is not None and qid not in ids:
            continue
        pieces, at = [], 0
        for e, letter in sorted(edits):
            pieces += [f"substr(body, {start + 1 + at}, {e - at})", f"'{letter}'"]
            at = e + 1
        pieces.append(f"substr(body, {start + 1 + at}, {n - at})")
        parts.append(f"SELECT '{qid}' AS query_id, {' || '.join(pieces)} AS q, {r} AS r FROM s WHERE seq_id = '{seq_id}' AND length(body) >= {start + n}")
    return f"s AS ({SEQ[name]}), q AS ({' UNION ALL '.join(parts)})"


def range_sql(name: str, ids=None) -> str:
    return f"""WITH {cuts_sql(name, ids)}, w AS (SELECT query_id, seq_id, start, length(q) AS m, r, levenshtein(substr(body, start + 1, length(q)), q) AS d
  FROM (SELECT query_id, q, r, seq_id, body, unnest(range(0, length(body) - length(q) + 1)) AS start FROM s, q WHERE length(body) >= length(q)))
SELECT query_id, seq_id, CAST(start AS BIGINT) AS start, CAST(m AS INT) AS len, CAST(d AS INT) AS distance FROM w WHERE d <= r"""


def all_sql(name: str, ids=None, radius: int = 2) -> str:
    return f"""WITH {cuts_sql(name, ids)}, w AS (SELECT query_id, seq_id, start, len, levenshtein(substr(body, start + 1, len), q) AS d FROM (
  SELECT query_id, q, seq_id, body, start, unnest(range(greatest(1, length(q) - {radius}), length(q) + {radius} + 1)) AS len FROM (
    SELECT query_id, q, seq_id, body, unnest(range(0, length(body))) AS start FROM s, q)) WHERE start + len <= length(body))
SELECT query_id, seq_id, CAST(start AS BIGINT) AS start, CAST(len AS INT) AS len, CAST(d AS INT) AS distance FROM w WHERE d <= {radius}"""


def knn_sql(name: str, k: int, ids=None) -> str:
    return f"""WITH {cuts_sql(name, ids)}, w AS (SELECT query_id, seq_id, start, length(q) AS m, levenshtein(substr(body, start + 1, length(q)), q) AS d
  FROM (SELECT query_id, q, seq_id, body, unnest(range(0, length(body) - length(q) + 1)) AS start FROM s, q WHERE length(body) >= length(q)))
SELECT * FROM (SELECT query_id, seq_id, CAST(start AS BIGINT) AS start, CAST(m AS INT) AS len, CAST(d AS INT) AS distance, CAST(row_number() OVER (PARTITION BY query_id ORDER BY d, seq_id, start) AS INT) AS rank FROM w) WHERE rank <= {k}"""


def _ranged(name: str, **how):
    build = {k: v for k, v in how.items() if k in ("min_exp", "levels", "capacity", "coefs")}
    rest = {k: v for k, v in how.items() if k not in build and k != "group"}

    def run(spark: SparkSession, d: str) -> DataFrame:
        index = index_of(spark, d, name, **build)
        return range_search(index.coarse(how["group"]) if "group" in how else index, cut_queries(spark, d, name), **rest)

    return run


for _key, _name, _how in (
    ("range_search", "event_log", {}),
    ("range_search_progressive", "event_log", {"plan": "progressive"}),
    ("range_search_long_first", "event_log", {"plan": "progressive", "order": "desc"}),
    ("range_search_one_coefficient", "event_log", {"coefs": 1}),
    ("range_search_one_row", "event_log", {"levels": 1}),
    ("range_search_capacity_16", "event_log", {"capacity": 16}),
    ("range_search_capacity_1024", "event_log", {"capacity": 1024}),
    ("range_search_super_boxes", "event_log", {"group": 16}),
    ("range_search_super_boxes_wide", "segment", {"min_exp": 3, "group": 4}),
    ("range_search_orders", "order_priority", {"levels": 3}),
    ("range_search_flags", "line_flags", {"levels": 3, "capacity": 128}),
    ("range_search_short_strings", "event_user", {}),
    ("range_search_segments", "segment", {"min_exp": 3}),
    ("range_search_vectors", "vec_symbols", {"min_exp": 4, "capacity": 8}),
):
    query(_key, range_sql(_name))(_ranged(_name, **_how))


def small(spark, d):
    return [Query(x.query_id, x.q, 2) for x in cut_queries(spark, d, "event_log", ids=("plain", "head"))]


@query("range_all_lengths", all_sql("event_log", ("plain", "head")))
def range_all_lengths(spark, d):
    return range_search(index_of(spark, d), small(spark, d), "all")


@query("range_best_per_start", f"SELECT query_id, seq_id, start, len, distance FROM (SELECT *, row_number() OVER (PARTITION BY query_id, seq_id, start ORDER BY distance, len) AS nth FROM ({all_sql('event_log', ('plain', 'head'))})) WHERE nth = 1")
def range_best_per_start(spark, d):
    return range_search(index_of(spark, d), small(spark, d), "best_per_start")


@query("range_best_per_end", f"SELECT query_id, seq_id, start, len, distance FROM (SELECT *, row_number() OVER (PARTITION BY query_id, seq_id, start + len ORDER BY distance, len) AS nth FROM ({all_sql('event_log', ('plain', 'head'))})) WHERE nth = 1")
def range_best_per_end(spark, d):
    return range_search(index_of(spark, d), small(spark, d), "best_per_end")


ENDS = f"SELECT query_id, seq_id, CAST(start + len AS BIGINT) AS end_pos, min(distance) AS distance FROM ({all_sql('event_log', ('plain', 'head'))}) GROUP BY query_id, seq_id, start + len"


@query("nfa_scan", ENDS)
def nfa_scan(spark, d):
    return baselines.nfa_scan(index_of(spark, d).chunks, small(spark, d))


@query("dp_scan", ENDS)
def dp_scan(spark, d):
    return baselines.dp_scan(index_of(spark, d).chunks, small(spark, d))


@query("scan_range", range_sql("event_log"))
def scan_range(spark, d):
    return baselines.scan_range(index_of(spark, d).chunks, cut_queries(spark, d, "event_log"))


@query("fd1_scan", range_sql("event_log"))
def fd1_scan(spark, d):
    return baselines.fd1_scan(index_of(spark, d).chunks, cut_queries(spark, d, "event_log"), EVENTS)


for _key, _name, _k, _ids, _how in (
    ("knn_two_phase", "event_log", 10, ("plain", "edited"), {}),
    ("knn_points", "event_log", 10, ("plain", "edited"), {"strategy": "points"}),
    ("knn_iterative", "event_log", 10, ("plain", "edited"), {"strategy": "iterative"}),
    ("knn_enough_boxes", "event_log", 10, ("plain", "edited"), {"seed_boxes": "enough"}),
    ("knn_one_box", "event_log", 10, ("plain", "edited"), {"seed_boxes": 1}),
    ("knn_best_windows_only", "event_log", 10, ("plain", "edited"), {"verify_all": False}),
    ("knn_one_coefficient", "event_log", 10, ("plain", "edited"), {"coefs": 1}),
    ("knn_brief_query", "event_log", 5, ("brief",), {}),
    ("knn_orders", "order_priority", 10, ("o1",), {}),
    ("knn_flags", "line_flags", 20, ("self",), {}),
):
    def _near(spark, d, name=_name, k=_k, ids=_ids, how=_how):
        return knn.knn_search(index_of(spark, d, name), cut_queries(spark, d, name, k, ids), **how)

    query(_key, knn_sql(_name, _k, _ids))(_near)


@query("scan_knn", knn_sql("event_log", 10, ("plain", "edited")))
def scan_knn(spark, d):
    found = baselines.scan_knn(index_of(spark, d).chunks, cut_queries(spark, d, "event_log", 10, ("plain", "edited")))
    return found.select("query_id", "seq_id", "start", "len", "distance", "rank")


@query("nfa_knn")
def nfa_knn(spark, d):
    """The k closest ends by automaton scans with a doubling radius; the number of scans beside."""
    found, rounds = baselines.nfa_knn(index_of(spark, d).chunks, cut_queries(spark, d, "event_log", 10, ("plain",))[0])
    return found.withColumn("scans", F.lit(rounds))


@query("whole_match", f"SELECT seq_id, CAST(levenshtein(body, 'part 12') AS INT) AS distance FROM ({SEQ['part_words']}) WHERE levenshtein(body, 'part 12') <= 8")
def whole_match(spark, d):
    return knn.whole_match(src.part_words(spark, d), "part 12", 8, src.TEXT28)


@query("lost_answers", f"SELECT query_id, count(*) AS compared, CAST(0 AS BIGINT) AS lost FROM ({range_sql('event_log')}) GROUP BY query_id")
def lost_answers(spark, d):
    """Answers of the exhaustive scan (on chunks with no halo but a window's) that the search lost: none."""
    q = cut_queries(spark, d, "event_log")
    ix = index_of(spark, d, "event_log", 5, 2, 16, 2, 64, 63)
    return cost.recall(range_search(index_of(spark, d), q), baselines.scan_range(ix.chunks, q))


# ---- queries longer than the halo: whole strings are the truth ------------------------------------
def short_halo(spark: SparkSession, d: str) -> BoxIndex:
    """Chunks of 32 letters with the least halo that an index takes: the queries reach over three borders."""
    return index_of(spark, d, "event_log", 4, 2, 16, 2, 32, 31)


@query("range_search_short_halo", range_sql("event_log"))
def range_search_short_halo(spark, d):
    return range_search(short_halo(spark, d), cut_queries(spark, d, "event_log"))


@query("range_all_lengths_short_halo", all_sql("event_log", ("plain", "head")))
def range_all_lengths_short_halo(spark, d):
    return range_search(short_halo(spark, d), small(spark, d), "all")


@query("scan_range_short_halo", range_sql("event_log"))
def scan_range_short_halo(spark, d):
    return baselines.scan_range(short_halo(spark, d).chunks, cut_queries(spark, d, "event_log"))


@query("nfa_scan_short_halo", ENDS)
def nfa_scan_short_halo(spark, d):
    return baselines.nfa_scan(short_halo(spark, d).chunks, small(spark, d))


@query("fd1_scan_short_halo", range_sql("event_log"))
def fd1_scan_short_halo(spark, d):
    return baselines.fd1_scan(short_halo(spark, d).chunks, cut_queries(spark, d, "event_log"), EVENTS)


@query("knn_short_halo", knn_sql("event_log", 10, ("plain", "edited")))
def knn_short_halo(spark, d):
    return knn.knn_search(short_halo(spark, d), cut_queries(spark, d, "event_log", 10, ("plain", "edited")))


# ---- verifiers, answer spaces of k-NN -------------------------------------------------------------
for _v in ("bitparallel", "dp", "cascade"):
    def _verified(spark, d, v=_v):
        return range_search(index_of(spark, d), cut_queries(spark, d, "event_log"), verifier=v)

    query(f"range_verifier_{_v}", range_sql("event_log"))(_verified)

_K_ALL = 6
_all_near = f"""WITH {cuts_sql('segment', ('s',))}, w AS (SELECT query_id, seq_id, start, len, levenshtein(substr(body, start + 1, len), q) AS d FROM (
  SELECT query_id, q, seq_id, body, start, unnest(range(1, 2 * length(q) + 1)) AS len FROM (
    SELECT query_id, q, seq_id, body, unnest(range(0, length(body))) AS start FROM s, q)) WHERE start + len <= length(body))
SELECT * FROM (SELECT query_id, seq_id, CAST(start AS BIGINT) AS start, CAST(len AS INT) AS len, CAST(d AS INT) AS distance, CAST(row_number() OVER (PARTITION BY query_id ORDER BY d, seq_id, start, len) AS INT) AS rank FROM w) WHERE rank <= {_K_ALL}"""


@query("knn_all_lengths", _all_near)
def knn_all_lengths(spark, d):
    """The closest substrings of any length."""
    return knn.knn_search(index_of(spark, d, "segment", 3, 2, 8, 2), cut_queries(spark, d, "segment", _K_ALL, ("s",)), mode="all")


@query("knn_non_overlapping")
def knn_non_overlapping(spark, d):
    """The closest windows that share no letter with a closer one."""
    return knn.knn_search(index_of(spark, d, "segment", 3, 2, 8, 2), cut_queries(spark, d, "segment", 5, ("s",)), mode="non_overlapping")


def _partial_sql(name: str, letters: str, min_exp: int, levels: int, capacity: int, ids: tuple) -> str:
    """Bounds of every piece of the cut queries to every box, with counts alone where a string's end is in reach."""
    n, parts = range(len(letters)), []
    for qid, _, _, m, edits, r in CUTS[name]:
        if qid not in ids:
            continue
        m -= sum(1 for _, letter in edits if not letter)
        for no, (offset, w) in enumerate(partition_query(m, min_exp, levels)):
            u = f"substr(q, {offset + 1}, {w})"
            a = [cnt(u, c) for c in letters]
            h = [f"{cnt(f'substr(q, {offset + 1}, {w // 2})', c)} - {cnt(f'substr(q, {offset + 1 + w // 2}, {w // 2})', c)}" for c in letters]
            gap = lambda x, v: "greatest(" + " + ".join(f"greatest(0, {x[i]} - {v}_hi_{i})" for i in n) + ", " + " + ".join(f"greatest(0, {v}_lo_{i} - ({x[i]}))" for i in n) + ")"
            edge = f"(start_lo <= {r} OR start_hi >= seq_len - w - {r})"
            fd = f"CASE WHEN {edge} THEN {gap(a, 'a')} ELSE greatest({gap(a, 'a')}, ({gap(a, 'a')} + {gap(h, 'b')}) / 2.0) END"
            parts.append(f"SELECT query_id, CAST({no} AS INT) AS piece_no, w, seq_id, box_no, CAST({fd} AS DOUBLE) AS fd FROM b, q WHERE query_id = '{qid}' AND w = {w} AND {fd} <= {r}")
    exps = list(range(min_exp, min_exp + levels))
    return f"WITH {cuts_sql(name, ids)}, b AS ({boxes_sql(name, exps, capacity, 2, letters)}) " + " UNION ALL ".join(parts)


@query("partial_range", _partial_sql("event_log", EVENTS.letters, 5, 2, 64, ("plain", "edited", "head")))
def partial_range(spark, d):
    """Boxes within the radius of each piece, by bounds alone."""
    return piece_bounds(index_of(spark, d), cut_queries(spark, d, "event_log", ids=("plain", "edited", "head"))).select("query_id", "piece_no", "w", "seq_id", "box_no", "fd")


@query("candidate_regions")
def regions_query(spark, d):
    return candidate_regions(index_of(spark, d, capacity=16), cut_queries(spark, d, "event_log", ids=("plain", "edited", "head")))


def _bound_sql(name: str, letters: str, w: int, capacity: int, qid: str) -> str:
    n = range(len(letters))
    over = " + ".join(f"greatest(0, {cnt('u', letters[i])} - a_hi_{i})" for i in n)
    under = " + ".join(f"greatest(0, a_lo_{i} - {cnt('u', letters[i])})" for i in n)
    e = w.bit_length() - 1
    return f"""WITH {cuts_sql(name, (qid,))}, p AS (SELECT query_id, substr(q, length(q) - {w} + 1, {w}) AS u FROM q), b AS ({boxes_sql(name, [e], capacity, 1, letters)})
SELECT seq_id, box_no, CAST(greatest({over}, {under}) AS DOUBLE) AS fd FROM b, p"""


@query("box_distance", _bound_sql("event_log", EVENTS.letters, 64, 64, "plain"))
def box_distance(spark, d):
    """Count bound of a query's last 64 letters to every box of one row."""
    q = cut_queries(spark, d, "event_log", ids=("plain",))[0]
    ix = index_of(spark, d, "event_log", 6, 1, 64, 1)
    return piece_bounds(ix, [Query("tail", q.q[-64:])]).select("seq_id", "box_no", "fd")


@query("search_cost")
def search_cost(spark, d):
    return cost.search_cost(index_of(spark, d, "line_flags", 5, 3, 64), cut_queries(spark, d, "line_flags"))


@query("total_pages", f"SELECT CAST(sum(ceil(length(body) / 1024.0)) AS BIGINT) AS total_pages FROM ({SEQ['line_flags']})")
def total_pages(spark, d):
    return cost.total_pages(index_of(spark, d, "line_flags").chunks)


@query("page_runs")
def page_runs(spark, d):
    ix, q = index_of(spark, d, "line_flags", 5, 3, 64), cut_queries(spark, d, "line_flags")
    return cost.page_runs(cost.pages(regions(candidate_cells(ix, q), 64, F.lit(0))))


@query("query_pieces", """WITH RECURSIVE l AS (SELECT DISTINCT CAST(length(text) AS BIGINT) AS m FROM benchmark),
p(m, used, w) AS (SELECT m, m - m % 16, CAST(0 AS BIGINT) FROM l UNION ALL
  SELECT m, used - last, last FROM (SELECT m, used, least(64, 1 << CAST(floor(log2(used)) AS INT)) AS last FROM p WHERE used > 0))
SELECT CAST(m AS INT) AS m, CAST(used AS INT) AS offset_, CAST(w AS INT) AS w FROM p WHERE w > 0""")
def query_pieces(spark, d):
    """Pieces of queries as long as the benchmark passages (three resolutions from 16 letters)."""
    pieces = F.udf(lambda m: partition_query(m, 4, 3), "array<struct<offset_:int,w:int>>")
    lengths = src.read_table(spark, d, "benchmark").select(F.length("text").alias("m")).distinct()
    return lengths.select("m", F.explode(pieces("m")).alias("p")).select("m", "p.offset_", "p.w")


@query("vector_space", "SELECT n AS w, CAST((w + 1) * (w + 2) * (w + 3) * (w + 4) // 24 AS BIGINT) AS vectors FROM (SELECT DISTINCT CAST(count(*) AS INT) AS n, CAST(count(*) AS HUGEINT) AS w FROM events GROUP BY user_id)")
def vector_space(spark, d):
    """Possible count vectors of the users' event strings: of as many letters as a user has events, over five."""
    w = src.read_table(spark, d, "events").groupBy("user_id").agg(F.count("*").cast("int").alias("w")).select("w").distinct()
    return w.select("w", cost.vector_space("w", 5).alias("vectors"))


@query("sql_functions", f"{VEC} SELECT id, CAST(greatest({fd1_sql('x', 'y')}, {fd2_sql('x', 'y')}) AS DOUBLE) AS fd, {_join_sql(vec_sql('x'))} AS f FROM p")
def sql_functions(spark, d):
    """``sw_fd`` and ``sw_freq`` as SQL functions."""
    vectors.register_sql(spark, A)
    w = pairs(spark, d).select("id", F.col("x").alias("s"), vectors.wavelet2(F.col("x"), A).alias("x"), vectors.wavelet2(F.col("y"), A).alias("y"))
    return w.select("id", F.expr("sw_fd(x.a, x.b, y.a, y.b)").alias("fd"), text_of(F.expr("sw_freq(s)")).alias("f"))


@query("box_agg", f"SELECT seq_id, min({cnt('body', 'c')}) AS lo, max({cnt('body', 'c')}) AS hi FROM (SELECT seq_id, substr(body, start + 1, 32) AS body FROM (SELECT seq_id, body, unnest(range(0, length(body) - 31)) AS start FROM ({SEQ['event_user']}))) GROUP BY seq_id")
def box_agg(spark, d):
    """One box of all windows of each string, by the aggregate."""
    w = windows(src.event_user(spark, d), 32, EVENTS)
    made = w.groupBy("seq_id").agg(vectors.box_agg(F.col("a"), len(EVENTS)).alias("box"))
    at = EVENTS.letters.index("c")
    return made.select("seq_id", F.col("box.lo")[at].cast("long").alias("lo"), F.col("box.hi")[at].cast("long").alias("hi"))


@query("windows_of", f"SELECT seq_id, CAST(start AS BIGINT) AS start, substr(body, start + 1, 5) AS piece FROM (SELECT seq_id, body, unnest(range(0, length(body) - 4)) AS start FROM ({SEQ['part_words']}) WHERE length(body) >= 5)")
def windows_of(spark, d):
    from seqwave.functions.tables import register_tables

    register_tables(spark)
    src.part_words(spark, d).createOrReplaceTempView("sw_words")
    return spark.sql("SELECT w.seq_id, t.start, t.piece FROM sw_words w, LATERAL windows_of(w.body, 5) t")


@query("matches_in", f"""WITH w AS (SELECT seq_id, body, start, unnest(range(4, 7)) AS len FROM (SELECT seq_id, body, unnest(range(0, length(body))) AS start FROM ({SEQ['part_words']})))
SELECT seq_id, CAST(start AS BIGINT) AS start, CAST(len AS INT) AS len, CAST(levenshtein(substr(body, start + 1, len), 'wdget') AS INT) AS distance FROM w WHERE start + len <= length(body) AND levenshtein(substr(body, start + 1, len), 'wdget') <= 1""")
def matches_in(spark, d):
    from seqwave.functions.tables import register_tables

    register_tables(spark)
    src.part_words(spark, d).createOrReplaceTempView("sw_words")
    return spark.sql("SELECT w.seq_id, t.start, t.len, t.distance FROM sw_words w, LATERAL matches_in(w.body, 'wdget', 1) t")


@query("substring_space", f"SELECT seq_id, CAST((SELECT sum(greatest(0, length(body) - l + 1)) FROM range(60, 69) t(l)) AS BIGINT) AS substrings FROM ({SEQ['order_priority']})")
def substring_space(spark, d):
    n = F.length("body")
    each = F.aggregate(F.sequence(F.lit(60), F.lit(68)), F.lit(0).cast("long"), lambda acc, k: acc + F.greatest(F.lit(0), n - k + 1))
    return src.order_priority(spark, d).select("seq_id", each.alias("substrings"))
