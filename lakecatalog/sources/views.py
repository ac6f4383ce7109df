"""The given tables seen as a store of datasets: paths, access logs, provenance, status records, documents."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lakecatalog.sources.tables import STRUCTURED, read


def order_files(spark: SparkSession, sf_dir: str, *, shipped: bool = True) -> DataFrame:
    """One file for each order: a path with segment, data centre, day, version and shard (V-ORD); without `shipped` no
    line is read and there is no `last_prov`."""
    orders, customer = read(spark, sf_dir, "orders"), read(spark, sf_dir, "customer")
    nation, region = read(spark, sf_dir, "nation"), read(spark, sf_dir, "region")
    rows = orders.join(customer, orders.o_custkey == customer.c_custkey).join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    if shipped:
        last = read(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.max("l_shipdate").alias("last_prov"))
        rows = rows.join(last, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    day = F.date_format("o_orderdate", "yyyy-MM-dd")
    version = (F.col("o_orderkey") % 3).cast("int")
    owned = F.concat(F.lit("/lake/orders/"), F.col("c_mktsegment"), F.lit("/cust-"), F.col("o_custkey").cast("string"))
    dataset = F.concat_ws("/", owned, F.concat(F.lit("dc-"), F.col("r_name")), day, F.concat(F.lit("v"), version.cast("string")))
    return rows.select(
        F.concat(dataset, F.lit("/part-"), F.lpad(F.col("o_orderkey").cast("string"), 9, "0")).alias("path"), dataset.alias("dataset"),
        F.col("c_mktsegment").alias("segment"), F.col("r_name").alias("dc"), day.alias("day"), version.alias("version"), F.col("o_orderkey").alias("shard"),
        F.col("o_custkey").alias("owner"), F.col("c_nationkey").alias("team"), F.col("o_orderstatus").alias("schema_label"), F.col("o_totalprice").alias("bytes"),
        (F.col("o_orderstatus") == "F").alias("deleted"), F.col("o_orderdate").alias("created"), *(["last_prov"] if shipped else []),
    )


def order_datasets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The datasets of V-ORD, their shards folded."""
    rows = order_files(spark, sf_dir)
    return rows.groupBy("dataset").agg(F.min("owner").alias("owner"), F.min("team").alias("team"), F.min("dc").alias("dc"), F.min("day").alias("day"), F.min("version").alias("version"), F.min("segment").alias("segment"), F.min("shard").alias("first_shard"), F.min("schema_label").alias("schema_label"), F.count(F.lit(1)).alias("n_shards"), F.sum("bytes").alias("bytes"), F.min("created").alias("created"), F.max("last_prov").alias("last_prov")).withColumnRenamed("dataset", "path")


def access_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """job, dataset, mode, ts: each event writes its dataset and reads that of its user's event before (V-ACCESS)."""
    events = read(spark, sf_dir, "events")
    own = F.concat(F.lit("/lake/k"), F.get_json_object("props", "$.k"), F.lit("/"), F.date_format("ts", "yyyy-MM-dd"))
    before = F.lag("dataset").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    rows = events.select("event_id", "user_id", "ts", own.alias("dataset")).withColumn("before", before)
    both = F.explode(F.array(F.struct(F.col("dataset").alias("d"), F.lit("write").alias("mode")), F.struct(F.col("before").alias("d"), F.lit("read").alias("mode"))))
    return rows.withColumn("x", both).select(F.col("event_id").alias("job"), F.col("x.d").alias("dataset"), F.col("x.mode").alias("mode"), "ts").filter("dataset is not null")


def star_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst, kind: supplier to part to order to customer to nation to region (V-STAR)."""
    line, orders, customer, nation = (read(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "nation"))
    name = lambda kind, key: F.concat(F.lit(f"{kind}/"), F.col(key).cast("string"))
    parts = [
        line.select(name("supplier", "l_suppkey").alias("src"), name("part", "l_partkey").alias("dst"), F.lit("supplies").alias("kind")).distinct(),
        line.join(orders.select("o_orderkey"), F.col("l_orderkey") == F.col("o_orderkey"), "left_semi").select(name("part", "l_partkey").alias("src"), name("order", "l_orderkey").alias("dst"), F.lit("ordered").alias("kind")).distinct(),
        orders.select(name("order", "o_orderkey").alias("src"), name("customer", "o_custkey").alias("dst"), F.lit("placed").alias("kind")),
        customer.select(name("customer", "c_custkey").alias("src"), name("nation", "c_nationkey").alias("dst"), F.lit("lives").alias("kind")),
        nation.select(name("nation", "n_nationkey").alias("src"), name("region", "n_regionkey").alias("dst"), F.lit("lies").alias("kind")),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def star_steps(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    """V-STAR by layer: (src, dst) as the keys that the names of `star_edges` are made of."""
    line, orders, customer, nation = (read(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "nation"))
    step = lambda df, a, b: df.select(F.col(a).cast("long").alias("src"), F.col(b).cast("long").alias("dst"))
    return [
        step(line, "l_suppkey", "l_partkey"),
        step(line, "l_partkey", "l_orderkey").join(orders.select(F.col("o_orderkey").cast("long").alias("dst")), "dst", "left_semi").select("src", "dst"),
        step(orders, "o_orderkey", "o_custkey"),
        step(customer, "c_custkey", "c_nationkey"),
        step(nation, "n_nationkey", "n_regionkey"),
    ]


def ship_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """job = supplier, reads parts and writes orders (V-SHIP)."""
    line = read(spark, sf_dir, "lineitem")
    both = F.explode(F.array(F.struct(F.concat(F.lit("part/"), F.col("l_partkey").cast("string")).alias("d"), F.lit("read").alias("mode")), F.struct(F.concat(F.lit("order/"), F.col("l_orderkey").cast("string")).alias("d"), F.lit("write").alias("mode"))))
    return line.withColumn("x", both).select(F.col("l_suppkey").alias("job"), F.col("x.d").alias("dataset"), F.col("x.mode").alias("mode"), F.col("l_shipdate").alias("ts"))


def chain_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turn t reads turn t - 1 of its conversation; turns of assistants are transient (V-CHAIN)."""
    turns = read(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    name = lambda a, c, t: F.concat(F.lit("conv/"), F.col(f"{a}.{c}").cast("string"), F.lit("/"), F.col(f"{a}.{t}").cast("string"))
    a, b = turns.alias("a"), turns.alias("b")
    met = a.join(b, (F.col("a.conv_id") == F.col("b.conv_id")) & (F.col("a.turn") + 1 == F.col("b.turn")))
    return met.select(F.col("a.conv_id").alias("conv_id"), F.col("b.turn").alias("turn"), name("a", "conv_id", "turn").alias("src"), name("b", "conv_id", "turn").alias("dst"), (F.col("a.role") == "assistant").alias("src_transient"), (F.col("b.role") == "assistant").alias("dst_transient"))


def status_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """row_key, module, ok, code, ts (V-STATUS)."""
    k = F.get_json_object("props", "$.k").cast("int")
    return read(spark, sf_dir, "events").select(F.col("user_id").alias("row_key"), F.concat(F.lit("m"), (k % 4).cast("string")).alias("module"), (F.col("event_type") != "error").alias("ok"), (k % 10).alias("code"), "ts", "event_id")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document as a dataset with content (V-DOC)."""
    docs, labels = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    rows = docs.join(labels, "doc_id", "left")
    return rows.select("doc_id", F.concat(F.lit("/lake/docs/"), "source", F.lit("/"), "lang", F.lit("/"), F.col("doc_id").cast("string")).alias("path"), "text", F.col("source").alias("store"), F.col("lang").alias("format"), F.coalesce(F.col("quality") == 1, F.lit(False)).alias("described"), F.coalesce(F.col("toxic") == 1, F.lit(False)).alias("sensitive"), "n_chars")


def page_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, raw, norm, host, segments: normalised without scheme, common prefixes, query, fragment and suffix (V-URL)."""
    bare = F.regexp_replace(F.regexp_replace(F.lower("url"), r"^[a-z]+://", ""), r"[?#].*$", "")
    norm = F.regexp_replace(F.regexp_replace(F.regexp_replace(bare, r"^(www\.|m\.)", ""), r"\.html?$", ""), r"/$", "")
    rows = read(spark, sf_dir, "pages").select("page_id", F.col("url").alias("raw"), norm.alias("norm"))
    return rows.withColumn("host", F.substring_index("norm", "/", 1)).withColumn("segments", F.split("norm", "/"))


def text_form(column: str, kind: str) -> Column:
    """A value as text that is the same in every engine: numbers with a point in ten-thousandths, times to the second."""
    if kind in ("double", "float"):
        return F.floor(F.col(column) * 10000).cast("string")
    if kind.startswith("timestamp"):
        return F.date_format(column, "yyyy-MM-dd HH:mm:ss")
    return F.col(column).cast("string")


def column_values(spark: SparkSession, sf_dir: str, tables: tuple[str, ...] = STRUCTURED) -> DataFrame:
    """table, column, value of every cell (V-COL): one scan of each table, no shuffle."""
    out = None
    for t in tables:
        df = read(spark, sf_dir, t)
        cells = df.select(F.explode(F.array(*(F.struct(F.lit(c).alias("column"), text_form(c, k).alias("value")) for c, k in df.dtypes))).alias("x")).select(F.lit(t).alias("table"), "x.*")
        out = cells if out is None else out.union(cells)
    return out


def document_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """job, dataset, mode: documents of one size class are made by one job, which reads those with even ids."""
    docs = read(spark, sf_dir, "documents").select(F.floor(F.col("n_chars") / 64).cast("long").alias("job"), F.col("doc_id").alias("dataset"))
    return docs.filter("dataset % 2 = 0").select("job", "dataset", F.lit("read").alias("mode")).union(docs.select("job", "dataset", F.lit("write").alias("mode")))


def order_writes(shard: Column, slow: bool = False) -> Column:
    """Modules that write a row around its removal, as (starts, ends) in hours: each works on some of the rows."""
    made = [(4, -2, 10), (5, 23, 44), (3, 26, 46), *([(11, 20, 53)] if slow else [])]
    return F.array_compact(F.array(*(F.when(shard % k == 0, F.struct(F.lit(a).alias("starts"), F.lit(z).alias("ends"))) for k, a, z in made)))
