"""Operators around the methods: scans, joins, aggregates, windows, sets and functions, each with its SQL."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import dealt, page_text, read, text_of, words_of

RELATIONAL: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def _op(name: str, sql: str | None = None):
    def add(f):
        RELATIONAL[name] = (f, sql)
        return f

    return add


def _langs():
    return Window.partitionBy("lang")


def _users():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """left with the last value of right whose time is not after its own, by key: one sort of both sides together, no pairs."""
    rows = left.select(key, at, F.lit(1).alias("own"), F.struct(*left.columns).alias("row"), F.lit(None).cast(dict(right.dtypes)[value]).alias(value))
    rows = rows.unionByName(right.select(key, at, F.lit(0).alias("own"), F.lit(None).cast(rows.schema["row"].dataType).alias("row"), value))
    last = F.last(value, ignorenulls=True).over(Window.partitionBy(key).orderBy(at, "own", value).rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("last", last).filter("own = 1").select("row.*", F.col("last").alias(value))


def banded(left: DataFrame, right: DataFrame, value: str, width: int, shared: list[str] | None = None) -> DataFrame:
    """Pairs whose values differ by at most width: an equi-join on bands of that width, each left row in three of them."""
    shared = shared or []
    a = left.withColumn("_band", F.explode(F.array(*[F.floor(F.col(value) / width) + d for d in (-1, 0, 1)])))
    b = right.withColumn("_band", F.floor(F.col(value) / width))
    r = b.select(*[F.col(c).alias(f"r_{c}") if c not in ("_band", *shared) else F.col(c) for c in b.columns])
    return a.join(r, ["_band", *shared]).filter(F.abs(F.col(value) - F.col(f"r_{value}")) <= width).drop("_band")


_op("scan_documents", "SELECT doc_id, n_chars FROM documents WHERE n_chars > 3000")(lambda s, d: read(s, d, "documents").filter("n_chars > 3000").select("doc_id", "n_chars"))
_op("filter_docs", "SELECT doc_id, lang, source FROM documents WHERE lang IN ('en', 'fr') AND n_chars BETWEEN 500 AND 2000 AND source LIKE 'src1%' AND text IS NOT NULL")(
    lambda s, d: read(s, d, "documents").filter(F.col("lang").isin("en", "fr") & F.col("n_chars").between(500, 2000) & F.col("source").like("src1%") & F.col("text").isNotNull()).select("doc_id", "lang", "source"))
_op("join_doc_labels", "SELECT d.doc_id, d.lang, l.quality, l.toxic FROM documents d JOIN labels l USING (doc_id)")(lambda s, d: read(s, d, "documents").select("doc_id", "lang").join(read(s, d, "labels"), "doc_id").select("doc_id", "lang", "quality", "toxic"))
_op("join_orders_lineitem", "SELECT o_orderpriority, count(*) AS n, sum(l_quantity)::BIGINT AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")(
    lambda s, d: read(s, d, "lineitem").select("l_orderkey", "l_quantity").join(read(s, d, "orders").select("o_orderkey", "o_orderpriority").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("bigint").alias("qty")))
_op("docs_with_labels", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")(lambda s, d: read(s, d, "documents").select("doc_id").join(read(s, d, "labels"), "doc_id", "left_semi"))
_op("docs_without_labels", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda s, d: read(s, d, "documents").select("doc_id").join(read(s, d, "labels"), "doc_id", "left_anti"))
_op("left_join_nations", "SELECT r_name, count(n_nationkey) AS n FROM region LEFT JOIN nation ON r_regionkey = n_regionkey AND n_name < 'M' GROUP BY r_name")(
    lambda s, d: read(s, d, "region").join(read(s, d, "nation").filter("n_name < 'M'"), F.col("r_regionkey") == F.col("n_regionkey"), "left").groupBy("r_name").agg(F.count("n_nationkey").alias("n")))
_op("full_join_keys", "SELECT count(*) AS n, count(d.doc_id) AS a, count(p.page_id) AS b FROM documents d FULL JOIN pages p ON d.doc_id = p.page_id * 3")(
    lambda s, d: read(s, d, "documents").select("doc_id").join(read(s, d, "pages").select((F.col("page_id") * 3).alias("k")), F.col("doc_id") == F.col("k"), "full").agg(F.count(F.lit(1)).alias("n"), F.count("doc_id").alias("a"), F.count("k").alias("b")))
_op("theta_contains", "SELECT b.item_id, count(*) AS n FROM benchmark b JOIN documents d ON contains(lower(d.text), lower(substr(b.text, 1, 12))) GROUP BY b.item_id")(
    lambda s, d: read(s, d, "documents").select("text").join(F.broadcast(read(s, d, "benchmark")).select("item_id", F.lower(F.substring("text", 1, 12)).alias("t")), F.contains(F.lower("text"), "t")).groupBy("item_id").agg(F.count(F.lit(1)).alias("n")))


@_op("range_len_band", "SELECT a.source, count(*) AS n FROM documents a JOIN documents b ON a.source = b.source AND abs(a.n_chars - b.n_chars) <= 50 WHERE a.doc_id < b.doc_id GROUP BY a.source")
def _(s: SparkSession, d: str) -> DataFrame:
    rows = read(s, d, "documents").select("doc_id", "source", "n_chars")
    return banded(rows, rows, "n_chars", 50, ["source"]).filter("doc_id < r_doc_id").groupBy("source").agg(F.count(F.lit(1)).alias("n"))


@_op("interval_events", "SELECT a.event_type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.event_type")
def _(s: SparkSession, d: str) -> DataFrame:
    rows = read(s, d, "events").select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    return banded(rows, rows.drop("event_type"), "us", 3_600_000_000, ["user_id"]).filter("r_us > us").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@_op("asof_events", "SELECT event_id, (SELECT max(o_orderdate) FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts)::TIMESTAMP AS last_order FROM events")
def _(s: SparkSession, d: str) -> DataFrame:
    events = read(s, d, "events").select("event_id", F.col("user_id").alias("k"), F.col("ts").cast("timestamp").alias("at"))
    orders = read(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").cast("timestamp").alias("at")).withColumn("last_order", F.col("at"))
    return as_of(events, orders, "k", "at", "last_order").select("event_id", "last_order")


_AGG = "count(*) AS n, sum(n_chars)::BIGINT AS chars"
_aggs = (F.count, F.sum)


def _grouped(rows) -> DataFrame:
    return rows.agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


_op("agg_docs", "SELECT lang, count(*) AS n, count(DISTINCT source) AS sources, count(*) FILTER (n_chars > 2000) AS n_long, min(n_chars) AS lo, max(n_chars) AS hi FROM documents GROUP BY lang")(
    lambda s, d: read(s, d, "documents").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("source").alias("sources"), F.count_if(F.col("n_chars") > 2000).alias("n_long"), F.min("n_chars").alias("lo"), F.max("n_chars").alias("hi")))
_op("cube_docs", f"SELECT lang, source, {_AGG} FROM documents GROUP BY CUBE (lang, source)")(lambda s, d: _grouped(read(s, d, "documents").cube("lang", "source")))
_op("rollup_docs", f"SELECT lang, source, {_AGG} FROM documents GROUP BY ROLLUP (lang, source)")(lambda s, d: _grouped(read(s, d, "documents").rollup("lang", "source")))
_op("gsets_docs", f"SELECT lang, source, {_AGG} FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")(lambda s, d: _grouped(read(s, d, "documents").groupingSets([[F.col("lang")], [F.col("source")], []], "lang", "source")))
_op("pivot_lang_quality", "SELECT lang, count(*) FILTER (quality = 0) AS q0, count(*) FILTER (quality = 1) AS q1 FROM documents JOIN labels USING (doc_id) GROUP BY lang")(
    lambda s, d: read(s, d, "documents").select("doc_id", "lang").join(read(s, d, "labels"), "doc_id").groupBy("lang").pivot("quality", [0, 1]).count().na.fill(0).select("lang", F.col("0").alias("q0"), F.col("1").alias("q1")))
_op("sketches_docs")(lambda s, d: read(s, d, "documents").groupBy("lang").agg(F.approx_count_distinct("source").alias("sources"), F.percentile_approx("n_chars", 0.5, 10000).alias("median")))
_op("quantiles_docs", "SELECT lang, quantile_cont(n_chars, 0.5)::DOUBLE AS median FROM documents GROUP BY lang")(lambda s, d: read(s, d, "documents").groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("median")))
_op("win_rank_docs", "SELECT doc_id, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS quarter, round(percent_rank() OVER w, 9) AS pr FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars DESC)".replace("row_number() OVER w", "row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id)"))(
    lambda s, d: read(s, d, "documents").select("doc_id", "lang", "n_chars").withColumns({"rn": F.row_number().over(_langs().orderBy(F.desc("n_chars"), "doc_id")), "rk": F.rank().over(_langs().orderBy(F.desc("n_chars"))), "dr": F.dense_rank().over(_langs().orderBy(F.desc("n_chars"))), "quarter": F.ntile(4).over(_langs().orderBy(F.desc("n_chars"), "doc_id")), "pr": F.round(F.percent_rank().over(_langs().orderBy(F.desc("n_chars"))), 9)}).drop("lang", "n_chars"))
_op("win_running", "SELECT o_orderkey, sum(1) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)::BIGINT AS n_before, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 30 DAY PRECEDING AND CURRENT ROW) AS last_month FROM orders")(
    lambda s, d: read(s, d, "orders").select("o_orderkey", F.sum(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("n_before"), F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy(F.unix_micros(F.col("o_orderdate").cast("timestamp"))).rangeBetween(-30 * 86_400_000_000, 0)).alias("last_month")))
_op("win_lag", "SELECT event_id, lag(event_type) OVER w AS prev, lead(event_type) OVER w AS next, first_value(event_type) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(
    lambda s, d: read(s, d, "events").select("event_id", F.lag("event_type").over(_users()).alias("prev"), F.lead("event_type").over(_users()).alias("next"), F.first("event_type").over(_users()).alias("first")))
_op("topk_longest", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 25")(lambda s, d: read(s, d, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(25))
_op("topk_per_lang", "SELECT lang, doc_id, r FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 5")(
    lambda s, d: read(s, d, "documents").withColumn("r", F.row_number().over(_langs().orderBy(F.desc("n_chars"), "doc_id"))).filter("r <= 5").select("lang", "doc_id", "r"))
_op("page_offset", "SELECT doc_id FROM documents ORDER BY n_chars, doc_id LIMIT 10 OFFSET 30")(lambda s, d: read(s, d, "documents").orderBy("n_chars", "doc_id").offset(30).limit(10).select("doc_id"))


def _vocabulary(s: SparkSession, d: str, lang: str) -> DataFrame:
    return read(s, d, "documents").filter(F.col("lang") == lang).select(F.explode(words_of("text")).alias("word"))


_VOC = r"SELECT unnest(regexp_extract_all(lower(text), '\p{{L}}+')) AS word FROM documents WHERE lang = '{}'"
_op("vocab_intersect", f"({_VOC.format('en')}) INTERSECT ({_VOC.format('de')})")(lambda s, d: _vocabulary(s, d, "en").intersect(_vocabulary(s, d, "de")))
_op("vocab_except", f"({_VOC.format('fr')}) EXCEPT ({_VOC.format('es')})")(lambda s, d: _vocabulary(s, d, "fr").subtract(_vocabulary(s, d, "es")))
_op("vocab_union", f"SELECT count(*) AS n FROM (({_VOC.format('fr')}) UNION ({_VOC.format('es')}))")(lambda s, d: _vocabulary(s, d, "fr").unionByName(_vocabulary(s, d, "es")).distinct().agg(F.count(F.lit(1)).alias("n")))
_op("except_all", f"SELECT word, count(*) AS n FROM (({_VOC.format('es')}) EXCEPT ALL ({_VOC.format('fr')})) GROUP BY word")(lambda s, d: _vocabulary(s, d, "es").exceptAll(_vocabulary(s, d, "fr")).groupBy("word").agg(F.count(F.lit(1)).alias("n")))
_op("fn_string", "SELECT p_partkey, upper(p_name) AS a, substr(p_name, 2, 4) AS b, replace(p_name, 'e', '3') AS c, translate(p_brand, 'Brand', 'bRAND') AS e, levenshtein(p_name, p_type) AS f, lpad(p_brand, 12, '*') AS g, reverse(p_name) AS h, md5(p_name) AS i, ascii(p_name) AS j, split_part(p_name, ' ', 1) AS k FROM part")(
    lambda s, d: read(s, d, "part").select("p_partkey", F.upper("p_name").alias("a"), F.substring("p_name", 2, 4).alias("b"), F.replace(F.col("p_name"), F.lit("e"), F.lit("3")).alias("c"), F.translate("p_brand", "Brand", "bRAND").alias("e"), F.levenshtein("p_name", "p_type").alias("f"), F.lpad("p_brand", 12, "*").alias("g"), F.reverse("p_name").alias("h"), F.md5("p_name").alias("i"), F.ascii("p_name").alias("j"), F.split_part(F.col("p_name"), F.lit(" "), F.lit(1)).alias("k")))
_op("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS a, year(o_orderdate)::INT AS b, date_diff('day', DATE '1990-01-01', o_orderdate::DATE)::INT AS c, (o_orderdate::DATE + INTERVAL 2 MONTH)::DATE AS e, dayofyear(o_orderdate)::INT AS f FROM orders")(
    lambda s, d: read(s, d, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").alias("a"), F.year("o_orderdate").alias("b"), F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date")).alias("c"), F.add_months(F.to_date("o_orderdate"), 2).alias("e"), F.dayofyear("o_orderdate").alias("f")))
_op("fn_math", "SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS a, round(exp(l_discount), 6) AS b, round(sqrt(l_quantity), 6) AS c, (l_partkey & 255) AS e, bit_count(l_partkey)::INT AS f, xor(l_partkey, l_suppkey) AS g, l_partkey % 7 AS h FROM lineitem")(
    lambda s, d: read(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.log("l_extendedprice"), 6).alias("a"), F.round(F.exp("l_discount"), 6).alias("b"), F.round(F.sqrt("l_quantity"), 6).alias("c"), F.col("l_partkey").bitwiseAND(255).alias("e"), F.bit_count("l_partkey").alias("f"), F.col("l_partkey").bitwiseXOR(F.col("l_suppkey")).alias("g"), F.pmod("l_partkey", F.lit(7)).alias("h")))
_op("fn_array", r"SELECT doc_id, len(w) AS n, len(list_distinct(w)) AS n_distinct, len(list_filter(w, lambda x: length(x) > 6)) AS n_long, list_sum(list_transform(w, lambda x: length(x)))::BIGINT AS chars, array_to_string(list_sort(list_distinct(w))[1:3], ' ') AS first3 FROM (SELECT doc_id, regexp_extract_all(lower(text), '\p{L}+') AS w FROM documents) WHERE len(w) > 0")(
    lambda s, d: read(s, d, "documents").select("doc_id", words_of("text").alias("w")).filter(F.size("w") > 0).select("doc_id", F.size("w").cast("bigint").alias("n"), F.size(F.array_distinct("w")).cast("bigint").alias("n_distinct"), F.size(F.filter("w", lambda x: F.length(x) > 6)).cast("bigint").alias("n_long"), F.aggregate("w", F.lit(0).cast("bigint"), lambda a, x: a + F.length(x)).alias("chars"), F.array_join(F.slice(F.array_sort(F.array_distinct("w")), 1, 3), " ").alias("first3")))


@_op("fn_map", r"SELECT doc_id, word, n FROM (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS word FROM documents) GROUP BY ALL) WHERE word IN ('the', 'und', 'les', 'los')")
def _(s: SparkSession, d: str) -> DataFrame:
    rows = read(s, d, "documents").select("doc_id", F.explode(words_of("text")).alias("word")).groupBy("doc_id", "word").agg(F.count(F.lit(1)).alias("n"))
    maps = rows.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("word", "n"))).alias("m"))
    return maps.select("doc_id", F.explode(F.map_filter("m", lambda k, v: k.isin("the", "und", "les", "los"))).alias("word", "n"))


_op("fn_json", "SELECT event_id, json_extract_string(props, '$.' || k) AS v FROM (SELECT event_id, props, list_sort(json_keys(props))[1] AS k FROM events)")(lambda s, d: read(s, d, "events").select("event_id", F.from_json("props", "map<string,string>").alias("m")).select("event_id", F.element_at("m", F.element_at(F.array_sort(F.map_keys("m")), 1)).alias("v")))
_op("fn_struct", "SELECT lang, doc_id, n_chars FROM (SELECT lang, doc_id, n_chars, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r <= 2")(
    lambda s, d: read(s, d, "documents").withColumn("r", F.row_number().over(_langs().orderBy(F.desc("n_chars"), "doc_id"))).filter("r <= 2").groupBy("lang").agg(F.collect_list(F.struct("doc_id", "n_chars")).alias("rows")).select("lang", F.inline("rows")))
_op("page_text", "SELECT page_id, trim(regexp_replace(regexp_replace(regexp_replace(coalesce(html, ''), '(?is)<script\\b.*?</script>|<style\\b.*?</style>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '\\s+', ' ', 'g')) AS body FROM pages")(lambda s, d: read(s, d, "pages").select("page_id", page_text().alias("body")))
_op("dedup_exact", "SELECT min(doc_id) AS doc_id, count(*) AS n FROM documents GROUP BY md5(coalesce(text, ''))")(lambda s, d: read(s, d, "documents").groupBy(F.md5(text_of("text").cast("binary")).alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("n")).drop("h"))


@_op("contains_accelerated", "SELECT doc_id FROM documents WHERE contains(regexp_replace(lower(text), '[^\\p{L}\\p{N}]+', '', 'g'), 'thatthe')")
def _(s: SparkSession, d: str) -> DataFrame:
    """A substring predicate through the signature file: candidates first, then the text."""
    from ..plans.workbench import workbench
    from . import signature

    index = workbench(s, d).index()
    return contains_accelerated(index, "thatthe", signature).select((F.col("ord") - 1).alias("doc_id"))


def contains_accelerated(index, term: str, signature) -> DataFrame:
    wanted = signature.term_bits(index.corpus.sparkSession.createDataFrame([(term,)], "term string"), index.code, index.layout)
    hits = signature.probe(index.slices, wanted).select("ord")
    return index.corpus.join(hits, "ord", "left_semi").filter(F.contains("body", F.lit(term)))


@_op("vector_rerank", "SELECT vec_id, score, r::INT AS rank FROM (SELECT vec_id, score, row_number() OVER (ORDER BY score DESC, vec_id) AS r FROM (SELECT e.vec_id, round(list_sum(list_transform(range(1, len(e.embedding) + 1), lambda i: (e.embedding[i]::DOUBLE * q.embedding[i]::DOUBLE)::DECIMAL(30,12)))::DOUBLE, 6) AS score FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = 0) q)) WHERE r <= 20")
def _(s: SparkSession, d: str) -> DataFrame:
    """Dot product with one vector, by higher-order functions: a signal for another ranking of opened documents."""
    rows = read(s, d, "embeddings").select("vec_id", "embedding")
    q = rows.filter("vec_id = 0").select(F.col("embedding").alias("q"))  # one row
    part = F.zip_with("embedding", "q", lambda a, b: (a.cast("double") * b.cast("double")).cast("decimal(30,12)"))
    dot = F.aggregate(part, F.lit(0).cast("decimal(38,12)"), lambda acc, x: (acc + x).cast("decimal(38,12)"))
    scored = rows.crossJoin(F.broadcast(q)).select("vec_id", F.round(dot.cast("double"), 6).alias("score"))
    top = scored.orderBy(F.desc("score"), "vec_id").limit(20)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("score"), "vec_id")))


#: Vectors of rows, and of queries, in a block.
ROW_BLOCK, QUERY_BLOCK = 4096, 512


def vector_blocks(vectors: DataFrame, size: int) -> DataFrame:
    """dims, ids and x (all components in one list, each vector of length 1) of at most size vectors of one dimension count."""
    import pandas as pd

    def pack(batches):
        for batch in batches:
            for dims, rows in batch.groupby(batch["embedding"].map(len)):
                for k in range(0, len(rows), size):
                    part = rows.iloc[k : k + size]
                    x = np.stack([np.asarray(v, np.float64) for v in part["embedding"]])
                    x = x / np.abs(x).max(axis=1, keepdims=True)
                    x = x / np.sqrt((x * x).sum(axis=1, keepdims=True))
                    yield pd.DataFrame({"dims": [dims], "ids": [part["vec_id"].to_numpy()], "x": [x.reshape(-1)]})

    return vectors.mapInPandas(pack, "dims int, ids array<bigint>, x array<double>")


def cosine_topk(vectors: DataFrame, k: int = 20, every: int = 20) -> DataFrame:
    """query_id, vec_id, score, rank: for each row whose vec_id is divisible by every, the k rows nearest by cosine among all rows, its own too.

    Each block of queries meets each block of rows and sends on k rows a query; ties go to the smaller vec_id. Rows with a null id, without a
    vector, or with null, non-finite or only zero components take no part; vectors meet those of as many dimensions. Rows of one id
    ask together."""
    import pandas as pd

    from ..plans.lineage import cut

    x = F.transform("embedding", lambda v: v.cast("double"))
    sound = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("embedding", lambda v: v != 0)
    rows = dealt(vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), x.alias("embedding"))).filter(F.col("vec_id").isNotNull() & sound)
    blocks = cut(vector_blocks(rows, ROW_BLOCK))
    asked = cut(vector_blocks(rows.filter(F.col("vec_id") % every == 0), QUERY_BLOCK)).select(F.col("dims").alias("q_dims"), F.col("ids").alias("q_ids"), F.col("x").alias("q"))

    def best(batches):
        for batch in batches:
            for b in batch.itertuples(index=False):
                if b.q_dims != b.dims:  # not as a join key: one dimension count would put all pairs in one task
                    continue
                ids = np.asarray(b.ids)
                scores = np.asarray(b.q).reshape(-1, b.dims) @ np.asarray(b.x).reshape(-1, b.dims).T
                scores = np.round(np.clip(scores, -1, 1), 6) + 0.0
                found = []
                for own in scores:
                    at = np.arange(len(own)) if len(own) <= k else np.flatnonzero(own >= np.partition(own, -k)[-k])
                    found.append(at[np.lexsort((ids[at], -own[at]))][:k])
                query, at = np.repeat(np.arange(len(found)), [len(x) for x in found]), np.concatenate(found)
                yield pd.DataFrame({"query_id": np.asarray(b.q_ids)[query], "vec_id": ids[at], "score": scores[query, at]})

    pairs = asked.crossJoin(blocks).mapInPandas(best, "query_id bigint, vec_id bigint, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return pairs.withColumn("rank", rank).filter(F.col("rank") <= k)


_op("embedding_topk", "SELECT query_id, vec_id, score, r::INT AS rank FROM (SELECT query_id, vec_id, score, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM (SELECT q.vec_id AS query_id, e.vec_id, round(list_cosine_similarity(e.embedding::DOUBLE[], q.embedding::DOUBLE[]), 6) + 0.0::DOUBLE AS score FROM embeddings e, embeddings q WHERE q.vec_id % 20 = 0)) WHERE r <= 20")(
    lambda s, d: cosine_topk(read(s, d, "embeddings")))
