"""Posting lists from tables: one row a posting, never one array a term."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.storage import stored


def global_rank(df: DataFrame, order: list[str], name: str = "rank", partitions: int | None = None) -> DataFrame:
    """Adds the 0-based rank in a total order without a global window.

    Rows are range-sorted and written with their place in the partition; the
    partitions' sizes, one number each, become offsets that are broadcast.
    """
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    at = F.monotonically_increasing_id()
    cols = df.columns
    placed = df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("__at", at)
    placed = stored(placed.withColumn("__part", F.shiftright("__at", 33).cast("int")).withColumn("__at", F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))), "ranked")
    sizes = placed.groupBy("__part").agg(F.count("*").alias("__n"))
    # One row for each partition: the only window without a key, over a bounded table.
    offsets = sizes.withColumn("__off", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return placed.join(F.broadcast(offsets.select("__part", "__off")), "__part").select(*cols, (F.col("__at") + F.col("__off")).alias(name))


def build_postings(df: DataFrame, term: str | Column, key: str | Column, long_lists: bool = False) -> DataFrame:
    """(list_id, pos, key) of distinct keys; positions by a window for each list, or by one range sort where lists may be long."""
    t = F.col(term) if isinstance(term, str) else term
    k = F.col(key) if isinstance(key, str) else key
    p = df.select(t.cast("string").alias("list_id"), k.cast("long").alias("key")).where("list_id is not null and key is not null")
    if long_lists:
        return with_positions(p)
    # One shuffle and one sort: equal keys share a rank, and the first of them stays.
    w = Window.partitionBy("list_id").orderBy("key")
    ranked = p.select("list_id", (F.dense_rank().over(w) - 1).cast("long").alias("pos"), "key", F.lag("key").over(w).alias("__before"))
    return ranked.where("__before is null or __before < key").select("list_id", "pos", "key")


def with_positions(lists: DataFrame) -> DataFrame:
    """(list_id, pos, key) of distinct (list_id, key) for lists of any length: one range sort, then offsets of the partitions that a list spans."""
    n = int(lists.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = lists.select("list_id", "key").distinct().repartitionByRange(n, "list_id", "key").sortWithinPartitions("list_id", "key")
    at = F.monotonically_increasing_id()
    placed = stored(placed.withColumn("__at", at).withColumn("__part", F.shiftright("__at", 33).cast("int")), "ranked")
    # A row for each list of a partition; a list that spans partitions goes on counting.
    part = placed.groupBy("list_id", "__part").agg(F.min("__at").alias("__first"), F.count("*").alias("__n"))
    before = F.coalesce(F.sum("__n").over(Window.partitionBy("list_id").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    part = part.select("list_id", "__part", (before - F.col("__first")).alias("__off"))
    return placed.join(part, ["list_id", "__part"]).select("list_id", (F.col("__at") + F.col("__off")).cast("long").alias("pos"), "key")


def invert_text(df: DataFrame, doc: str, text: str, pattern: str = "[a-z]+", min_df: int = 1) -> DataFrame:
    """Distinct tokens of a text column as lists of document keys; terms of fewer documents go."""
    t = df.select(F.col(doc).alias("key"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(pattern), F.lit(0)))).alias("list_id")).distinct()
    if min_df > 1:
        t = t.join(t.groupBy("list_id").agg(F.count("*").alias("df")).where(F.col("df") >= min_df).select("list_id"), "list_id", "left_semi")
    return build_postings(t, "list_id", "key")


def assign_ids_by_url(pages: DataFrame) -> DataFrame:
    """page_id and its rank by (url, page_id)."""
    return global_rank(pages.select("url", "page_id"), ["url", "page_id"], "doc").select("page_id", "url", "doc")


ROWPOS = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus"

#: DuckDB: (list_id, key) of each family, the meaning of family() below.
FAMILY_SQL = {
    "rowpos_flag": f"select l_returnflag as list_id, row_number() over (order by {ROWPOS}) as key from lineitem",
    "prio_orders": "select distinct o_orderpriority as list_id, o_orderkey as key from orders",
    "supp_orders": "select distinct l_suppkey::varchar as list_id, l_orderkey as key from lineitem",
    "part_orders": "select distinct l_partkey::varchar as list_id, l_orderkey as key from lineitem",
    "month_orders": "select distinct strftime(l_shipdate, '%Y-%m') as list_id, l_orderkey as key from lineitem",
    "cust_orders": "select distinct o_custkey::varchar as list_id, o_orderkey as key from orders",
    "type_events": "select distinct event_type as list_id, event_id as key from events",
    "user_events": "select distinct user_id::varchar as list_id, event_id as key from events",
    "ts_events": "select distinct event_type as list_id, epoch_us(ts) as key from events",
    "doc_terms": "select list_id, key from (select distinct doc_id as key, unnest(regexp_extract_all(lower(text), '[a-z]+')) as list_id from documents) qualify count(*) over (partition by list_id) >= 64",
    "page_terms": "select list_id, key from (select distinct doc as key, unnest(regexp_extract_all(lower(html), '[a-z]+')) as list_id from (select html, row_number() over (order by url, page_id) - 1 as doc from pages)) qualify count(*) over (partition by list_id) >= 64",
    "doc_terms_all": "select distinct doc_id as key, unnest(regexp_extract_all(lower(text), '[a-z]+')) as list_id from documents",
    "page_terms_all": "select distinct doc as key, unnest(regexp_extract_all(lower(html), '[a-z]+')) as list_id from (select html, row_number() over (order by url, page_id) - 1 as doc from pages)",
    "zoned_orders": "select 'zoned' as list_id, o_orderkey as key from orders, (select count(*) // 5 as z from orders) where (o_orderkey // z) % 3 = 0 or ((o_orderkey // z) % 3 = 1 and o_totalprice < 60000) or ((o_orderkey // z) % 3 = 2 and o_totalprice < 8000)",
    "uniform_three": "select list_id, key from (select distinct 'uniform_' || j as list_id, cast('0x' || substr(md5(j || '/' || i), 1, 8) as bigint) as key from (select i::bigint as i from range((select count(*) from lineitem)) t(i)), (select j::bigint as j from range(3) t(j)))",
    "uniform": "select 'uniform' as list_id, key from (select distinct cast('0x' || substr(md5(cast(i as varchar)), 1, 8) as bigint) as key from range(20000) t(i))",
}


#: Families of few lists, each a share of the table: no window by list.
LONG = {"rowpos_flag", "prio_orders", "type_events", "ts_events", "zoned_orders", "uniform", "uniform_three"}


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def family_keys(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(list_id, key) of a named family."""
    r = lambda t: _read(spark, sf_dir, t)
    if name == "rowpos_flag":
        rows = global_rank(r("lineitem").select(*ROWPOS.split(", ")), ROWPOS.split(", "), "key")
        return rows.select(F.col("l_returnflag").alias("list_id"), (F.col("key") + 1).alias("key"))
    if name in ("prio_orders", "cust_orders"):
        return r("orders").select(F.col({"prio_orders": "o_orderpriority", "cust_orders": "o_custkey"}[name]).cast("string").alias("list_id"), F.col("o_orderkey").alias("key"))
    if name in ("supp_orders", "part_orders"):
        return r("lineitem").select(F.col({"supp_orders": "l_suppkey", "part_orders": "l_partkey"}[name]).cast("string").alias("list_id"), F.col("l_orderkey").alias("key"))
    if name == "month_orders":
        year, month = (x("l_shipdate").cast("string") for x in (F.year, F.month))
        return r("lineitem").select(F.concat(F.lpad(year, 4, "0"), F.lit("-"), F.lpad(month, 2, "0")).alias("list_id"), F.col("l_orderkey").alias("key"))
    if name in ("type_events", "user_events"):
        return r("events").select(F.col({"type_events": "event_type", "user_events": "user_id"}[name]).cast("string").alias("list_id"), F.col("event_id").alias("key"))
    if name == "ts_events":
        return r("events").select(F.col("event_type").alias("list_id"), F.unix_micros(F.to_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone()) if spark.conf.get("spark.sql.session.timeZone") != "UTC" else F.col("ts").cast("timestamp")).alias("key"))
    # doc_terms and page_terms are the measures' cut at 64 documents; the families of all terms have every posting.
    if name in ("doc_terms", "doc_terms_all"):
        return invert_text(r("documents"), "doc_id", "text", min_df=64 if name == "doc_terms" else 1).select("list_id", "key")
    if name in ("page_terms", "page_terms_all"):
        ids = assign_ids_by_url(r("pages").select("url", "page_id")).select("page_id", "doc")
        return invert_text(r("pages").select("page_id", "html").join(ids, "page_id"), "doc", "html", min_df=64 if name == "page_terms" else 1).select("list_id", "key")
    if name == "zoned_orders":
        o = r("orders")
        zone = F.call_function("div", F.col("o_orderkey"), F.col("z")) % 3
        o = o.crossJoin(F.broadcast(o.agg(F.call_function("div", F.count("*"), F.lit(5)).alias("z"))))
        price = F.col("o_totalprice")
        return o.where((zone == 0) | ((zone == 1) & (price < 60000)) | ((zone == 2) & (price < 8000))).select(F.lit("zoned").alias("list_id"), F.col("o_orderkey").alias("key"))
    if name == "uniform_three":
        # As many keys as lineitem has rows: a million each from a sixth of the unit scale on.
        i = spark.range(r("lineitem").count()).crossJoin(F.broadcast(spark.range(3).withColumnRenamed("id", "j")))
        return i.select(F.concat(F.lit("uniform_"), F.col("j").cast("string")).alias("list_id"), F.conv(F.substring(F.md5(F.concat_ws("/", F.col("j").cast("string"), F.col("id").cast("string"))), 1, 8), 16, 10).cast("long").alias("key")).distinct()
    if name == "uniform":
        return spark.range(20000).select(F.lit("uniform").alias("list_id"), F.conv(F.substring(F.md5(F.col("id").cast("string")), 1, 8), 16, 10).cast("long").alias("key")).distinct()
    raise KeyError(name)


def family(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Postings (list_id, pos, key) of a named family."""
    return build_postings(family_keys(spark, sf_dir, name), "list_id", "key", long_lists=name in LONG)


def family_cte(name: str) -> str:
    """DuckDB: `with p as (list_id, pos, key)` of a family."""
    return f"with p as (select list_id, row_number() over (partition by list_id order by key) - 1 as pos, key from ({FAMILY_SQL[name]}))"
