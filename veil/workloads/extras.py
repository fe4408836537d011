"""Operators one by one, sampling, baselines, streams, vectors: each as a query with its SQL where there is any."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from veil import agg as A
from veil import compact, ids, intcodec, joins, maskprod, masksum, metrics, properties, stream
from veil import rules as R
from veil.arith import P, add64, mul64, mulmod, powmod, sub64, sum64
from veil.baselines import elgamal, paillier
from veil.baselines.symmetric import AddOnly, Concat
from veil.compact import Features
from veil.ir import Col as c
from veil.ir import Count, HasWord, Product, Sum
from veil.prf import precompute, prf, prf_native
from veil.query import Q
from veil.workloads.tables import asymmetric, logical, scratch_root, sql_views, system

KEY = bytes(range(16))  # a fixed key for operator demonstrations; systems make their own
T = Q.table
QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def wrap(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql if sql.lstrip().startswith("WITH") else f"{sql_views()}\n{sql}"
        return f

    return wrap


def written(spark, df, name="rows"):
    path = f"{scratch_root(spark)}/{name}"
    df.write.parquet(path)
    return spark.read.parquet(path)


def ciphers(spark, sf_dir, where=None):
    """Events with inline ciphertexts: a, b additive, p, q multiplicative. Ids: the event's number, in blocks. A value of zero is
    no unit: it has no p."""
    d = logical(spark, sf_dir, "events")
    d = d if where is None else d.where(where)
    i = lambda k: F.col("e_id") + (k << 48)
    d = d.select(
        "e_id", "e_type", masksum.encrypt(F.col("e_value"), i(1), KEY).alias("a"), masksum.encrypt(F.col("e_user"), i(2), KEY).alias("b"),
        maskprod.encrypt(F.nullif("e_value", F.lit(0).cast("bigint")), i(3), KEY).alias("p"), maskprod.encrypt(F.col("e_growth"), i(4), KEY).alias("q"),
    )
    return written(spark, d, "ciphers")


@query("SELECT e_id, e_value + e_user AS added, e_value + 7 AS shifted, e_value * 3 AS scaled, e_value * -2 AS scaled_down, -e_value AS negated, e_value - e_user AS subtracted, CAST(0 AS BIGINT) AS zeroed FROM x_events")
def masksum_operations(spark, sf_dir):
    d, m = ciphers(spark, sf_dir), masksum
    a, b = F.col("a"), F.col("b")
    d = d.select("e_id", m.add(a, b).alias("added"), m.add_plain(a, 7).alias("shifted"), m.scale(a, 3).alias("scaled"), m.scale(a, -2).alias("scaled_down"), m.neg(a).alias("negated"), m.sub(a, b).alias("subtracted"), m.scale(a, 0).alias("zeroed"))
    d = written(spark, d)
    return masksum.decrypt(d, d.columns[1:], KEY, "e_id")


@query(f"SELECT e_id, e_value * e_growth AS multiplied, e_value * 5 AS scaled, e_growth * e_growth * e_growth AS cubed, CAST(1 AS BIGINT) AS inverse_times, e_growth AS divided FROM x_events WHERE e_value > 0 AND {P} > 0")
def maskprod_operations(spark, sf_dir):
    d, m = ciphers(spark, sf_dir, F.col("e_value") > 0), maskprod
    p, q = F.col("p"), F.col("q")
    d = d.select("e_id", m.mul(p, q).alias("multiplied"), m.mul_plain(p, 5).alias("scaled"), m.power(q, 3).alias("cubed"), m.mul(m.inv(q), q).alias("inverse_times"), m.div(m.mul(p, q), p).alias("divided"))
    d = written(spark, d)
    return maskprod.decrypt(d, d.columns[1:], KEY, "e_id")


@query("SELECT e_type, CAST(sum(e_value) AS BIGINT) AS plain_ids, CAST(sum(e_value) AS BIGINT) AS raw, CAST(sum(e_value) AS BIGINT) AS grouped FROM x_events GROUP BY 1")
def masksum_encryption_forms(spark, sf_dir):
    """Randomised, stateful and telescoped encryption; raw and grouped decryption."""
    d = logical(spark, sf_dir, "events").withColumn("r", masksum.random_id())
    d = written(spark, d)
    d = written(spark, d.select("e_id", "e_type", masksum.encrypt(F.col("e_value"), F.col("r"), KEY, telescope=False).alias("plain_ids"), masksum.encrypt(F.col("e_value"), F.col("e_id"), KEY, telescope=False).alias("raw"), masksum.encrypt(F.col("e_value"), F.col("e_id"), KEY).alias("grouped")), "forms")
    d = written(spark, masksum.decrypt(d, ["plain_ids", "grouped"], KEY, "e_id"), "half")
    d = masksum.decrypt(d, "raw", KEY, "e_id", grouped=False)
    return d.groupBy("e_type").agg(*(F.sum(n).alias(n) for n in ("plain_ids", "raw", "grouped")))


@query("SELECT count(*) AS n, CAST(0 AS BIGINT) AS differ, count(*) AS cached FROM x_events")
def prf_forms(spark, sf_dir):
    """The vectorised PRF against Spark's own AES, and precomputed masks."""
    d = logical(spark, sf_dir, "events").select("e_id", prf(F.col("e_id"), KEY).alias("x"), prf_native(F.col("e_id"), KEY).alias("y"))
    lo, hi = d.agg(F.min("e_id"), F.max("e_id")).first()
    cached = precompute(spark, lo or 0, -1 if hi is None else hi + 1, KEY).withColumnRenamed("id", "e_id")
    d = d.join(cached, "e_id", "left")
    return d.agg(F.count("*").alias("n"), F.coalesce(F.sum((F.col("x") != F.col("y")).cast("bigint")), F.lit(0).cast("bigint")).alias("differ"), F.sum((F.col("x") == F.col("mask")).cast("bigint")).alias("cached"))


@query(f"SELECT e_type, id, CAST(sum(card) AS BIGINT) AS card FROM (SELECT e_type, e_id AS id, 1 AS card FROM x_events UNION ALL SELECT e_type, e_id + 1, -1 FROM x_events) GROUP BY 1, 2 HAVING sum(card) <> 0")
def compaction_cancel_and_group(spark, sf_dir):
    """Net cardinalities of a telescoped sum by type."""
    return A.edges(logical(spark, sf_dir, "events"), ["e_type"], "e_id", {"card": F.lit(1)}, Features())


@query(f"SELECT e_type, id, CAST(sum(card) AS BIGINT) AS card FROM (SELECT e_type, e_id AS id, 3 AS card FROM x_events UNION ALL SELECT e_type, e_id + 1, -3 FROM x_events) GROUP BY 1, 2 HAVING sum(card) <> 0")
def compaction_without_folding(spark, sf_dir):
    """The same with the fold switched off: every row's ids are shuffled."""
    return A.edges(logical(spark, sf_dir, "events"), ["e_type"], "e_id", {"card": F.lit(3)}, Features(fold=False))


@query(f"SELECT e_type, min(e_id) AS lo, max(e_id) AS hi FROM (SELECT e_type, e_id, e_id - row_number() OVER (PARTITION BY e_type ORDER BY e_id) AS g FROM x_events) GROUP BY e_type, g")
def compaction_range_folding(spark, sf_dir):
    return A.islands(logical(spark, sf_dir, "events"), ["e_type"], "e_id")


@query(f"SELECT e_type, count(*) AS n FROM x_events GROUP BY 1")
def compaction_bitmaps(spark, sf_dir):
    d = A.bitmap_edges(logical(spark, sf_dir, "events"), ["e_type"], "e_id")
    return d.groupBy("e_type").agg(F.sum(F.bitmap_count("bits")).alias("n"))


@query("SELECT min(e_id) AS first_id, max(e_id) + 1 AS last_id, CAST(2 AS BIGINT) AS ids, CAST(sum(e_value) AS BIGINT) AS total FROM x_events")
def compaction_telescoping(spark, sf_dir):
    """A sum over all rows keeps two ids, whatever the number of rows."""
    d = ciphers(spark, sf_dir)
    v, ids = masksum.total(d, [], "a")
    m = ids.select("id", "card", mul64(prf(F.col("id"), KEY), F.col("card")).alias("m"))
    e = m.agg(F.min("id").alias("first_id"), F.max("id").alias("last_id"), F.count("*").alias("ids"), sum64(F.col("m")).alias("mask"))
    base = 1 << 48
    return v.withColumn("j", F.lit(1)).join(e.withColumn("j", F.lit(1)), "j").select((F.col("first_id") - base).alias("first_id"), (F.col("last_id") - base).alias("last_id"), "ids", sub64(F.col("v"), F.col("mask")).alias("total"))


@query("SELECT e_type, count(*) AS ids, count(*) AS decoded FROM x_events GROUP BY 1")
def compaction_integer_codecs(spark, sf_dir):
    """Ids by type through the wire format and back."""
    net = logical(spark, sf_dir, "events").select("e_type", F.col("e_id").alias("id"), F.lit(1).cast("bigint").alias("card"))
    blobs = A.packed(net, ["e_type"], "card", Features())

    @F.udf("bigint")
    def ids(b):
        return len(compact.unfold(intcodec.decode_runs(bytes(b))))

    d = blobs.groupBy("e_type").agg(F.sum(ids("blob")).alias("decoded"))
    return net.groupBy("e_type").agg(F.count("*").alias("ids")).join(d, "e_type")


RATES = (5, 25, 50, 75, 100)


def _rates(spark, sf_dir):
    """Events for each rate of a hash-like sample of their ids (an odd multiplier modulo 101 scatters them)."""
    d = logical(spark, sf_dir, "events").select("e_id", "e_value")
    return d.withColumn("rate", F.explode(F.array(*map(F.lit, RATES)))).where("e_id * e_id % 10007 * 37 % 101 < rate * 1.01")


_AT = "(SELECT e_id, e_value, rate FROM x_events, (SELECT unnest([5, 25, 50, 75, 100]) AS rate) WHERE e_id * e_id % 10007 * 37 % 101 < rate * 1.01)"


@query(f"SELECT rate, count(DISTINCT g) AS islands, count(*) AS n FROM (SELECT rate, e_id, e_id - row_number() OVER (PARTITION BY rate ORDER BY e_id) AS g FROM {_AT}) GROUP BY 1")
def sum_islands_under_sampling(spark, sf_dir):
    """How many id ranges the sum of a sample keeps: most near a half, one for all."""
    d = _rates(spark, sf_dir)
    n = d.groupBy("rate").agg(F.count("*").alias("n"))
    return A.islands(d, ["rate"], "e_id").groupBy("rate").agg(F.count("*").alias("islands")).join(n, "rate")


def sum_bytes_under_sampling(spark, sf_dir):
    """Bytes of a sample's sum: the engine's wire format with and without its techniques, Paillier of 2,048 bits, Concat."""
    d = _rates(spark, sf_dir)
    net = written(spark, A.edges(d, ["rate"], "e_id", {"card": F.lit(1)}, Features()), "net")
    size = lambda f, name: A.packed(net, ["rate"], "card", f).groupBy("rate").agg((F.sum(F.length("blob")) + 8).alias(name))
    out = d.groupBy("rate").agg(F.count("*").alias("n"), (17 * F.count("*")).alias("concat"), F.lit(512).alias("paillier"))
    for f, name in ((Features(), "engine"), (Features(pfor=False), "without_codecs"), (Features(pfor=False, fold=False), "without_folding")):
        out = out.join(size(f, name), "rate")
    return out


def sum_time_under_sampling(spark, sf_dir):
    """Seconds of a sample's encrypted sum, from ciphertexts to plaintext, against Paillier of 512 bits and plain."""
    import time

    from pyspark.sql.types import DoubleType, LongType, StructField, StructType

    k = paillier.generate(512)
    d = logical(spark, sf_dir, "events").select("e_id", "e_value", masksum.masked(F.col("e_value"), F.col("e_id"), KEY).alias("v"), paillier.encrypt_udf(k.public)("e_value").alias("c"))
    d = written(spark, d, "sampled")
    rows = []
    for rate in RATES:
        own = d.where(f"e_id * e_id % 10007 * 37 % 101 < {rate} * 1.01")

        def engine(own=own):
            v = own.agg(sum64(F.col("v")).alias("v")).first()[0]
            m = A.edges(own, [], "e_id", {"w": F.lit(1)}, Features()).agg(sum64(mul64(prf(F.col("id"), KEY), F.col("w"))).alias("m")).first()[0]
            return (v - m + (1 << 63)) % (1 << 64) - (1 << 63)

        took, found = [], set()
        for f in (engine, lambda own=own: paillier.total(own, [], ["c"], k.public).select(paillier.decrypt_udf(k)("c")).first()[0], lambda own=own: own.agg(F.sum("e_value")).first()[0]):
            t = time.perf_counter()
            found.add(f())
            took.append(time.perf_counter() - t)
        if len(found) != 1:
            raise ValueError(f"sums differ: {found}")
        rows.append((rate, *took))
    return spark.createDataFrame(rows, StructType([StructField("rate", LongType()), *(StructField(n, DoubleType()) for n in ("engine_sec", "paillier_sec", "plain_sec"))]))


def client_shares(spark, sf_dir):
    """Seconds and the trusted side's share of a query, means of five runs."""
    from veil.workloads.h22 import H

    e, rows = system(spark, sf_dir), []
    for name in ("h1", "h6", "h14", "h22"):
        runs = [metrics.halves(lambda name=name: e.run(H[name][0])) for _ in range(5)]
        rows.append((name, sum(t for t, _ in runs) / 5, sum(s for _, s in runs) / 5))
    return spark.createDataFrame(rows, "query string, seconds double, client_share double")


def operation_times(spark, sf_dir):
    """Nanoseconds of each scheme's operations over the events' values; asymmetric keys of 1,024 bits here, ``metrics.op_times`` takes any."""
    return metrics.op_times(logical(spark, sf_dir, "events").select(F.col("e_id").alias("i"), F.col("e_value").alias("v")), 1024, 10)


def operation_times_on_tables(spark, sf_dir):
    """Seconds of a job for each operation over all quantities and prices of lineitem, less those of reading them."""
    import time

    d = logical(spark, sf_dir, "lineitem").select(F.monotonically_increasing_id().alias("i"), "l_quantity", "l_extendedprice")
    i = lambda k: F.col("i") + (k << 48)
    v, p = masksum.masked(F.col("l_extendedprice"), i(1), KEY), maskprod.masked(F.col("l_extendedprice"), i(3), KEY)
    enc = written(spark, d.select("i", v.alias("a"), masksum.masked(F.col("l_quantity"), i(2), KEY).alias("b"), p.alias("p"), maskprod.masked(F.col("l_quantity"), i(4), KEY).alias("q")), "ops")
    jobs = {
        "read": enc.select("a", "b", "p", "q"), "MaskSum enc": d.select(v), "MaskSum dec": enc.select(sub64(F.col("a"), masksum.telescoped(i(1), KEY))), "MaskSum add": enc.select(add64(F.col("a"), F.col("b"))),
        "MaskSum add_plain": enc.select(add64(F.col("a"), 5)), "MaskSum scale": enc.select(mul64(F.col("a"), 5)), "MaskSum sub": enc.select(sub64(F.col("a"), F.col("b"))), "MaskProd enc": d.select(p),
        "MaskProd mul": enc.select(mulmod(F.col("p"), F.col("q"))), "MaskProd mul_plain": enc.select(mulmod(F.col("p"), 5)), "MaskProd power": enc.select(powmod(F.col("p"), 3)),
    }
    rows = []
    for name, job in jobs.items():
        t = time.perf_counter()
        job.write.format("noop").mode("overwrite").save()
        rows.append((name, time.perf_counter() - t))
    return spark.createDataFrame(rows, "job string, seconds double")


def encryption_overhead(spark, sf_dir):
    """Bytes and seconds of writing each table plain, by the engine, and by AsymSplit: Paillier for sums, ElGamal for products, keys
    of 1,024 bits. A table's files go once they are measured."""
    import time

    from veil.vault import Vault
    from veil.workloads.tables import CLUSTER, SPECS

    root, rows = scratch_root(spark), []
    vault = Vault(paillier_bits=1024)
    for name in ("lineitem", "orders", "customer", "supplier", "part", "nation", "region", "events"):
        d = logical(spark, sf_dir, name)
        t0 = time.perf_counter()
        d.write.parquet(f"{root}/plain/{name}")
        t1 = time.perf_counter()
        own = vault.encrypt_table(d, name, SPECS[name], f"{root}/engine/{name}", CLUSTER.get(name, ()), f"{root}-trusted/{name}")
        t2 = time.perf_counter()
        other = vault.encrypt_table(d, f"{name}_asym", asymmetric(SPECS[name]), f"{root}/asym/{name}", trusted=f"{root}-trusted/{name}")
        t3 = time.perf_counter()
        plain, engine, asym = (metrics.stored_bytes(spark, p) for p in (f"{root}/plain/{name}", own.path, other.path))
        rows.append((name, own.rows, plain, t1 - t0, engine, t2 - t1, asym, t3 - t2))
        metrics.remove(spark, root)
    return spark.createDataFrame(rows, "name string, n bigint, plain_bytes bigint, plain_sec double, engine_bytes bigint, engine_sec double, asym_bytes bigint, asym_sec double")


MEASURES = (sum_bytes_under_sampling, sum_time_under_sampling, client_shares, operation_times, operation_times_on_tables, encryption_overhead)
QUERIES.update({f.__name__: f for f in MEASURES})


@query("SELECT k AS rate, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS total FROM x_lineitem, (SELECT unnest([0, 2, 5, 8, 10]) AS k) WHERE l_discount <= k GROUP BY 1")
def sum_under_sampling(spark, sf_dir):
    """Encrypted sums of five shares of the rows, chosen by a public column; keys stay on the trusted side."""
    e = system(spark, sf_dir)
    f = e.scan("lineitem", "")
    info = f.cols["l_quantity"]
    d = f.df.select(F.col(info.rid).alias("rid"), F.col(info.phys["sum"]).alias("v"), F.col(f.cols["l_discount"].phys["public"]).alias("k"))
    d = d.withColumn("rate", F.explode(F.array(*(F.lit(k) for k in (0, 2, 5, 8, 10))))).where("k <= rate")
    v = written(spark, d.groupBy("rate").agg(sum64(F.col("v")).alias("v"), F.count("*").alias("n")), "values")
    net = written(spark, A.edges(d, ["rate"], "rid", {"w": F.lit(1)}, Features()), "ids")
    m = net.groupBy("rate").agg(sum64(mul64(prf(F.col("id") + info.block, e.vault.key("sum")), F.col("w"))).alias("m"))
    return v.join(m, "rate").select("rate", "n", sub64(F.col("v"), F.col("m")).alias("total"))


@query("SELECT e_type, CAST(sum(e_value) AS BIGINT) AS total, count(*) AS n, round(CAST(sum(e_value) AS DOUBLE) / count(*), 6) AS mean FROM x_events GROUP BY 1")
def sum_and_mean(spark, sf_dir):
    q = T("events").agg(["e_type"], total=Sum(c("e_value")), n=Count()).client(lambda d: d.selectExpr("*", "round(cast(total as double) / cast(n as double), 6) as mean"))
    return system(spark, sf_dir).run(q)


GROWTH = f"SELECT e_user, CAST(CASE WHEN g > {P // 2} THEN g - {P} ELSE g END AS BIGINT) AS growth FROM (SELECT e_user, list_reduce(list(CAST(e_growth AS HUGEINT)), lambda x, y: (x * y) % {P}) AS g FROM x_events GROUP BY 1)"


@query(GROWTH)
def product_of_growth(spark, sf_dir):
    """Products of all factors by user, modulo the prime."""
    return system(spark, sf_dir).run(T("events").agg(["e_user"], growth=Product(c("e_growth"))))


@query("SELECT c_mktsegment, count(*) AS n FROM x_customer GROUP BY 1")
def det_grouping(spark, sf_dir):
    return system(spark, sf_dir).run(T("customer").agg(["c_mktsegment"], n=Count()))


@query("SELECT c_custkey, c_acctbal FROM x_customer WHERE c_acctbal > 0 ORDER BY c_acctbal DESC, c_custkey LIMIT 25")
def ord_top(spark, sf_dir):
    q = T("customer").where(c("c_acctbal") > 0).client(lambda d: d.select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey").limit(25))
    return system(spark, sf_dir).run(q)


@query("SELECT o_orderkey, o_orderdate, rank() OVER (ORDER BY o_orderdate) AS place FROM x_orders WHERE o_orderdate > 2600 AND o_orderdate <= 2650")
def ord_window(spark, sf_dir):
    """A ranking window over order codes; the values cross afterwards."""
    from pyspark.sql.window import Window

    e = system(spark, sf_dir)
    f = e.scan("orders", "")
    day, key = f.cols["o_orderdate"], f.cols["o_orderkey"]
    lo, hi = e.vault.literals(spark, [(2600, day.spec, "ord"), (2650, day.spec, "ord")])
    code = F.col(day.phys["ord"])
    d = f.df.where((code > lo) & (code <= hi)).withColumn("place", F.rank().over(Window.orderBy(code)))
    return d.select(e.vault.plain(F.col(key.phys["det"]), key.spec, "det").alias("o_orderkey"), e.vault.plain(code, day.spec, "ord").alias("o_orderdate"), F.col("place").cast("bigint").alias("place"))


@query("SELECT d_lang, count(*) AS n FROM x_documents WHERE list_contains(string_split(lower(d_text), ' '), 'the') GROUP BY 1")
def search_documents(spark, sf_dir):
    return system(spark, sf_dir).run(T("documents").where(HasWord(c("d_text"), "the")).agg(["d_lang"], n=Count()))


@query("SELECT v_role, count(*) AS n FROM x_conversations WHERE list_contains(string_split(lower(v_text), ' '), 'the') GROUP BY 1")
def search_conversations(spark, sf_dir):
    return system(spark, sf_dir).run(T("conversations").where(HasWord(c("v_text"), "the")).agg(["v_role"], n=Count()))


@query("SELECT d_lang, CAST(sum(b_quality) AS BIGINT) AS good, CAST(sum(b_toxic) AS BIGINT) AS toxic, count(*) AS n FROM x_labels JOIN x_documents ON b_id = d_id GROUP BY 1")
def label_sums(spark, sf_dir):
    return system(spark, sf_dir).run(T("labels").join(T("documents"), ("b_id", "d_id")).agg(["d_lang"], good=Sum(c("b_quality")), toxic=Sum(c("b_toxic")), n=Count()))


@query("WITH v AS (SELECT label, generate_subscripts(embedding, 1) - 1 AS k, unnest(embedding) AS x FROM embeddings) SELECT label, CAST(k AS BIGINT) AS k, CAST(sum(CAST(round(CAST(x AS DOUBLE) * 1000000) AS BIGINT)) AS BIGINT) AS total FROM v GROUP BY 1, 2")
def vector_sums(spark, sf_dir):
    """Sums of masked vectors by label, element by element (an extension: the published system has no vectors)."""
    d = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "label", F.posexplode("embedding").alias("k", "x"))
    d = d.select("vec_id", "label", F.col("k").cast("bigint").alias("k"), F.round(F.col("x").cast("double") * 1_000_000).cast("bigint").alias("m"))
    i = F.col("vec_id") + F.shiftleft(F.col("k") + 100, 32)
    d = written(spark, d.select("label", "k", i.alias("rid"), masksum.masked(F.col("m"), i, KEY).alias("v")), "vectors")
    v = d.groupBy("label", "k").agg(sum64(F.col("v")).alias("v"))
    m = A.edges(d, ["label", "k"], "rid", {"w": F.lit(1)}, Features()).groupBy("label", "k").agg(sum64(mul64(prf(F.col("id"), KEY), F.col("w"))).alias("m"))
    return v.join(m, ["label", "k"]).select("label", "k", sub64(F.col("v"), F.col("m")).alias("total"))


@query("SELECT e_hour, e_type, CAST(sum(e_value) AS BIGINT) AS total, count(*) AS n FROM x_events GROUP BY 1, 2")
def sum_by_type_and_hour(spark, sf_dir):
    return system(spark, sf_dir).run(T("events").agg(["e_hour", "e_type"], total=Sum(c("e_value")), n=Count()))


@query("SELECT epoch(date_trunc('day', ts))::BIGINT AS day_second, event_type AS e_type, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS total, count(*) AS n FROM events GROUP BY 1, 2".replace("SELECT", "WITH x AS (SELECT 1) SELECT", 1))
def streaming_sums(spark, sf_dir):
    """The same over a stream of files: windows of a day, sums of masked values, ids as net rows."""
    raw = spark.read.parquet(f"{sf_dir}/events.parquet")
    d = raw.select(F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("e_type"), F.col("event_id").alias("rid"), masksum.masked(F.round(F.col("value") * 100).cast("bigint"), F.col("event_id"), KEY).alias("v"))
    path = f"{scratch_root(spark)}/stream"
    d.repartitionByRange(3, "ts").write.parquet(path)
    src = lambda: stream.source(spark, path, d.schema)
    names = [f"veil_{uuid.uuid4().hex}" for _ in range(2)]
    stream.drain(stream.windowed_values(src(), "ts", "1 day", "1 day", ["e_type"], "v"), names[0], f"{scratch_root(spark)}/ck", "complete")
    stream.drain(stream.windowed_edges(src(), "ts", "1 day", "1 day", ["e_type"], "rid"), names[1], f"{scratch_root(spark)}/ck", "complete")
    v = spark.table(names[0])
    m = spark.table(names[1]).where("card <> 0").groupBy("window", "e_type").agg(sum64(mul64(prf(F.col("id"), KEY), F.col("card"))).alias("m"))
    return v.join(m, ["window", "e_type"]).select(F.unix_timestamp("window.start").alias("day_second"), "e_type", sub64(F.col("v"), F.col("m")).alias("total"), "n")


@query("SELECT l_orderkey, l_linenumber, l_suppkey AS k, l_shipdate, r.o_orderkey AS r_o_orderkey FROM x_lineitem l ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM x_orders GROUP BY 1, 2) r ON l.l_suppkey = r.o_custkey AND l.l_shipdate >= r.o_orderdate")
def asof_join(spark, sf_dir):
    """For each shipment the latest earlier order of the customer of the supplier's number: as-of over order codes of one domain."""
    e = system(spark, sf_dir)
    day = e.vault.tables["orders"].specs["o_orderdate"]
    codes = e.vault.codes(spark, day, f"{scratch_root(spark)}/codes")  # 2**14 rows
    enc = lambda d, col: d.join(F.broadcast(codes), F.col(col) == F.col("value")).drop("value")
    left = enc(logical(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_suppkey").alias("k"), "l_shipdate"), "l_shipdate")
    right = enc(logical(spark, sf_dir, "orders"), "o_orderdate").groupBy(F.col("o_custkey").alias("k"), "code").agg(F.max("o_orderkey").alias("o_orderkey"))
    return joins.asof(left, right, ["k"], "code", ["o_orderkey"]).select("l_orderkey", "l_linenumber", "k", "l_shipdate", "r_o_orderkey")


@query("SELECT r.q AS q, count(*) AS n FROM x_orders JOIN (SELECT unnest(range(8)) AS q) r ON o_orderdate >= 1900 + 90 * r.q AND o_orderdate <= 1989 + 95 * r.q GROUP BY 1")
def range_join(spark, sf_dir):
    d = logical(spark, sf_dir, "orders").select("o_orderdate")
    r = spark.range(8).select(F.col("id").alias("q"), (1900 + 90 * F.col("id")).alias("lo"), (1989 + 95 * F.col("id")).alias("hi"))
    return joins.in_range(d, r, "o_orderdate", "lo", "hi", 100).groupBy("q").agg(F.count("*").alias("n"))


@query("SELECT e_id, e_type, CAST(sum(e_value) OVER (PARTITION BY e_type ORDER BY e_id) AS BIGINT) AS running FROM x_events")
def running_sums(spark, sf_dir):
    """Running sums: masked values by window; of a stretch's ids the first and the one after the last stay.

    Rows are numbered in order of (type, id), so a group's ids are consecutive and no two groups share one.
    """
    d = logical(spark, sf_dir, "events").select("e_id", "e_type", "e_value")
    d, _ = ids.numbered(written(spark, d.repartitionByRange("e_type", "e_id").sortWithinPartitions("e_type", "e_id"), "ordered"))
    d = written(spark, d.select("e_id", "e_type", "rid", masksum.masked(F.col("e_value"), F.col("rid"), KEY).alias("v")), "running")
    base = d.groupBy("e_type").agg(F.min("rid").alias("base"))
    d = joins.running_values(d, ["e_type"], "rid", F.col("v"), "total").join(base, "e_type")
    return d.select("e_id", "e_type", add64(sub64(F.col("total"), prf(F.col("base"), KEY)), prf(F.col("rid") + 1, KEY)).alias("running"))


@query("SELECT e_type, CAST(sum(e_value) AS BIGINT) AS total FROM x_events GROUP BY 1")
def baseline_add_only(spark, sf_dir):
    d = logical(spark, sf_dir, "events")
    d = written(spark, d.select("e_type", AddOnly.encrypt(F.col("e_value"), F.col("e_id"), KEY).alias("a")), "addonly")
    v, ids = AddOnly.total(d, ["e_type"], "a")
    m = ids.groupBy("e_type").agg(sum64(mul64(prf(F.col("id"), KEY), F.col("card"))).alias("m"))
    return v.join(m, "e_type").select("e_type", sub64(F.col("v"), F.col("m")).alias("total"))


@query("SELECT e_type, CAST(sum(e_value) AS BIGINT) AS total FROM x_events GROUP BY 1")
def baseline_concat(spark, sf_dir):
    d = written(spark, logical(spark, sf_dir, "events").select("e_type", Concat.encrypt(F.col("e_value"), KEY).alias("total")), "concat")
    return Concat.decrypt_sum(Concat.total(d, ["e_type"], "total"), ["e_type"], "total", KEY)


@query("SELECT e_type, CAST(sum(e_value) AS BIGINT) AS total FROM x_events GROUP BY 1")
def baseline_paillier(spark, sf_dir):
    """512-bit keys here; bench and metrics take 2,048."""
    k = paillier.generate(512)
    d = written(spark, logical(spark, sf_dir, "events").select("e_type", paillier.encrypt_udf(k.public)("e_value").alias("total")), "paillier")
    return paillier.total(d, ["e_type"], ["total"], k.public).select("e_type", paillier.decrypt_udf(k)("total").alias("total"))


@query("SELECT CAST(sum(e_value) AS BIGINT) AS total FROM x_events")
def baseline_packed_paillier(spark, sf_dir):
    """Five slots for a 512-bit key; 21 fit 2,048 bits. Slots are summed by the client."""
    k = paillier.generate(512)
    packed = paillier.Packed(k, slots=5)
    d = written(spark, paillier.packed_column(logical(spark, sf_dir, "events"), "e_value", "e_id", packed), "packed")
    s = paillier.total(d, [], ["c"], k.public).first()["c"]
    # short last blocks bring fewer biases: all blocks carry bias in the slots that they fill
    filled = {r.k: r.n for r in logical(spark, sf_dir, "events").groupBy((F.col("e_id") % 5).alias("k")).agg(F.count("*").alias("n")).collect()}
    raw = packed.dec(int.from_bytes(s, "big"), 0)
    return spark.createDataFrame([(sum(v - filled.get(i, 0) * (1 << 63) for i, v in enumerate(raw)),)], "total bigint")


@query(GROWTH)
def baseline_elgamal(spark, sf_dir):
    """All factors by user. Over the prime of the product scheme, so that SQL can tell what comes out; real keys take 2,048 bits."""
    k = elgamal.generate(p=P)
    d = written(spark, logical(spark, sf_dir, "events").select("e_user", elgamal.encrypt_udf(k)("e_growth").alias("growth")), "elgamal")
    return elgamal.product(d, ["e_user"], "growth", k)


@query("""SELECT t.*, CASE WHEN supported THEN e.n ELSE 0 END AS n FROM (SELECT count(*) AS n FROM x_events) e, (VALUES ('Paillier', 'asymmetric', 'add', true), ('Paillier', 'asymmetric', 'add_plain', true), ('Paillier', 'asymmetric', 'scale', true), ('Paillier', 'asymmetric', 'neg', true), ('Paillier', 'asymmetric', 'sub', true),
('AddOnly', 'symmetric', 'add', true), ('AddOnly', 'symmetric', 'add_plain', false), ('AddOnly', 'symmetric', 'scale', false), ('AddOnly', 'symmetric', 'neg', false), ('AddOnly', 'symmetric', 'sub', false),
('MaskSum', 'symmetric', 'add', true), ('MaskSum', 'symmetric', 'add_plain', true), ('MaskSum', 'symmetric', 'scale', true), ('MaskSum', 'symmetric', 'neg', true), ('MaskSum', 'symmetric', 'sub', true),
('ElGamal', 'asymmetric', 'mul', true), ('ElGamal', 'asymmetric', 'mul_plain', true), ('ElGamal', 'asymmetric', 'power', true), ('ElGamal', 'asymmetric', 'inv', true), ('ElGamal', 'asymmetric', 'div', true),
('MaskProd', 'symmetric', 'mul', true), ('MaskProd', 'symmetric', 'mul_plain', true), ('MaskProd', 'symmetric', 'power', true), ('MaskProd', 'symmetric', 'inv', true), ('MaskProd', 'symmetric', 'div', true)) AS t(scheme, kind, operation, supported)""")
def expressiveness(spark, sf_dir):
    """Operations that the schemes have, and for how many events each one's result decrypts right; Paillier of 256 bits, ElGamal over the product scheme's prime."""
    d = logical(spark, sf_dir, "events").select("e_id", "e_value", "e_user", "e_growth")
    key = lambda x, k: AddOnly.encrypt(F.col(x), F.col("e_id") + (k << 48), KEY)
    own = written(spark, ciphers(spark, sf_dir).join(d.withColumnRenamed("e_id", "id"), F.col("e_id") == F.col("id")).drop("id").withColumns({"x": key("e_value", 5), "y": key("e_user", 6)}), "operands")
    a, b, p, q, plain = F.col("a"), F.col("b"), F.col("p"), F.col("q"), {n: F.col(n) for n in ("e_value", "e_user", "e_growth")}
    m, v, u, g, one = maskprod, *plain.values(), F.lit(1).cast("bigint")
    unit = F.nullif("e_value", F.lit(0).cast("bigint"))
    # (scheme, operation, under encryption, plain); a product's inverse is held against what it takes off
    cases = [
        ("AddOnly", "add", AddOnly.add(F.col("x"), F.col("y")), v + u), ("MaskSum", "add", masksum.add(a, b), v + u), ("MaskSum", "add_plain", masksum.add_plain(a, 7), v + 7), ("MaskSum", "scale", masksum.scale(a, 3), v * 3),
        ("MaskSum", "neg", masksum.neg(a), -v), ("MaskSum", "sub", masksum.sub(a, b), v - u), ("MaskProd", "mul", m.mul(p, q), unit * g), ("MaskProd", "mul_plain", m.mul_plain(q, 5), g * 5), ("MaskProd", "power", m.power(q, 3), g * g * g),
        ("MaskProd", "inv", m.mul(m.inv(q), q), one), ("MaskProd", "div", m.div(m.mul(p, q), q), unit),
    ]
    names = [f"{s}_{o}" for s, o, *_ in cases]
    made = written(spark, own.select("e_id", *plain, *(x.alias(n) for n, (_, _, x, _) in zip(names, cases, strict=True))), "results")
    for scheme, of in ((masksum, names[:6]), (maskprod, names[6:])):
        made = scheme.decrypt(made, of, KEY, "e_id")
    right = made.select(F.explode(F.array(*(F.struct(F.lit(s).alias("scheme"), F.lit(o).alias("operation"), F.col(n).eqNullSafe(x).cast("bigint").alias("right")) for n, (s, o, _, x) in zip(names, cases, strict=True)))).alias("x"))
    right = right.groupBy("x.scheme", "x.operation").agg(F.sum("x.right").alias("n"))
    d = d.repartition(max(spark.sparkContext.defaultParallelism, d.count() // 50_000))
    right = right.unionByName(metrics.asymmetric_right(d.select(F.col("e_value").alias("a"), F.col("e_user").alias("b"), F.col("e_growth").alias("g")), 256))
    t = spark.createDataFrame(metrics.expressiveness(), "scheme string, kind string, operation string, supported boolean")
    return t.join(right, ["scheme", "operation"], "left").select("scheme", "kind", "operation", "supported", F.coalesce("n", F.lit(0).cast("bigint")).alias("n"))


#: runs of ids: of all events, of all but the last, of those up to the middle
_RUNS = "(SELECT k, count(*) AS runs FROM (SELECT k, e_id - coalesce(lag(e_id) OVER (PARTITION BY k ORDER BY e_id), e_id - 2) AS gap FROM x_events, (SELECT unnest([0, 1, 2]) AS k), (SELECT min(e_id) AS lo, max(e_id) AS hi FROM x_events) WHERE k = 0 OR k = 1 AND e_id < hi OR k = 2 AND e_id <= (lo + hi) // 2) WHERE gap > 1 GROUP BY k)"


@query(f"""SELECT operation, condition, x.runs AS runs_before, y.runs AS runs_after, y.runs <= x.runs AS compact
FROM (VALUES ('add', 'extends a range', 1, 0), ('add', 'cancels', 0, 1), ('add_plain', 'by definition', 0, 0), ('scale', 'grouped', 0, 0), ('neg', 'by definition', 0, 0), ('sub', 'cancels', 0, 2)) AS t(operation, condition, b, a)
JOIN {_RUNS} x ON x.k = b JOIN {_RUNS} y ON y.k = a""")
def compactness(spark, sf_dir):
    """Runs of the id lists of a sum over all events, before and after each operation."""
    d = logical(spark, sf_dir, "events").select("e_id").distinct()
    lo, hi = (F.lit(x) for x in d.agg(F.min("e_id"), F.max("e_id")).first())
    e, always = F.col("e_id"), F.lit(True)
    half = e > F.floor((lo + hi) / 2)
    # (list, cardinality, where); what is added to or taken off a list is a row of its own
    rows = [(0, 1, always), (1, 1, e < hi), (2, 1, e < hi), (2, 1, e == hi), (3, 1, always), (3, -1, e == hi), (4, 1, always), (5, 3, always), (6, -1, always), (7, 1, always), (7, -1, half)]
    d = d.select("e_id", F.explode(F.array(*(F.when(w, F.struct(F.lit(k).alias("of"), F.lit(n).cast("bigint").alias("card"))) for k, n, w in rows))).alias("x")).where("x is not null")
    net = d.groupBy("x.of", "e_id").agg(F.sum("x.card").alias("times")).where("times <> 0")
    runs = written(spark, A.islands(net, ["of", "times"], "e_id").groupBy("of").agg(F.count("*").alias("runs")), "runs")
    cases = [("add", "extends a range", 1, 2), ("add", "cancels", 0, 3), ("add_plain", "by definition", 0, 4), ("scale", "grouped", 0, 5), ("neg", "by definition", 0, 6), ("sub", "cancels", 0, 7)]
    t = spark.createDataFrame(cases, "operation string, condition string, b int, a int")
    t = t.join(runs.select(F.col("of").alias("b"), F.col("runs").alias("runs_before")), "b").join(runs.select(F.col("of").alias("a"), F.col("runs").alias("runs_after")), "a")
    return t.select("operation", "condition", "runs_before", "runs_after", (F.col("runs_after") <= F.col("runs_before")).alias("compact"))


def _value(e, columns) -> F.Column:
    """An expression of the rewrite rules over plain columns, exactly."""
    match e:
        case ("c", n):
            return columns[n].cast("decimal(38,0)")
        case ("add" | "sub" | "mul" as op, x, y):
            x, y = _value(x, columns), _value(y, columns)
            return (x + y if op == "add" else x - y if op == "sub" else x * y).cast("decimal(38,0)")
        case ("neg", x):
            return -_value(x, columns)
        case ("scale", x, int(m)):
            return (_value(x, columns) * F.lit(m)).cast("decimal(38,0)")
        case ("pow", x, int(m)):
            x = _value(x, columns)
            out = x
            for _ in range(m - 1):
                out = (out * x).cast("decimal(38,0)")
            return out
    raise TypeError(e)


@query("SELECT k, operators, scheme, n, CAST(0 AS BIGINT) AS differ FROM (VALUES (0, 2, 'sum'), (1, 2, 'prod'), (2, 1, 'sum'), (3, 1, 'prod'), (4, 3, 'sum')) AS t(k, operators, scheme), (SELECT count(*) AS n FROM x_events)")
def expression_rewriting(spark, sf_dir):
    """Operators that are left after rewriting, and the scheme of plaintext factors; both forms over all events, and where they differ."""
    a, b = ("c", "a"), ("c", "b")
    raw = [("add", ("add", ("add", a, b), a), b), ("mul", ("mul", a, ("pow", a, 2)), b), ("add", a, a), ("mul", a, a), ("neg", ("sub", a, b))]
    kind = [("times", 2, ("+", a, b)), ("times", 2, ("*", a, b)), ("+", a, a), ("*", a, a), ("+", a, b)]
    rows = [(k, R.size(R.rewrite(e)), R.scale_scheme(s)) for k, (e, s) in enumerate(zip(raw, kind, strict=True))]
    columns = {"a": F.col("e_value"), "b": F.col("e_user")}
    each = F.array(*(F.struct(F.lit(k).alias("k"), (~_value(e, columns).eqNullSafe(_value(R.rewrite(e), columns))).cast("bigint").alias("off")) for k, e in enumerate(raw)))
    found = logical(spark, sf_dir, "events").select(F.explode(each).alias("x")).groupBy("x.k").agg(F.count("*").alias("n"), F.sum("x.off").alias("differ"))
    return spark.createDataFrame(rows, "k int, operators int, scheme string").join(found, "k")


@query("SELECT count(*) AS columns, count(*) AS distinct_names FROM (SELECT unnest(range(19)))")
def crypto_schema(spark, sf_dir):
    e = system(spark, sf_dir)
    _ = e.vault.tables["lineitem"]
    d = e.vault.crypto_schema(spark).where("table = 'lineitem'")
    return d.agg(F.count("*").alias("columns"), F.count_distinct("anon_name").alias("distinct_names"))


@query("SELECT e_id, e_value + e_user AS added, e_value - e_user AS subtracted, (e_value * e_growth) AS multiplied, CAST(3 AS BIGINT) AS ids FROM x_events")
def sql_functions(spark, sf_dir):
    """Keyless operations from SQL text, on values that would be masked."""
    from veil import udf

    udf.register(spark)
    logical(spark, sf_dir, "events").createOrReplaceTempView("veil_events")
    n = spark.sql("SELECT count(*) AS n FROM veil_ids(4L, 10L, 3L)")
    d = spark.sql("SELECT e_id, veil_add64(e_value, e_user) AS added, veil_sub64(e_value, e_user) AS subtracted, veil_mulmod(e_value, e_growth) AS multiplied FROM veil_events")
    return d.join(F.broadcast(n.withColumnRenamed("n", "ids")))


@query("SELECT name, schemes, n, lo, hi FROM (VALUES ('l_discount', 'public'), ('l_extendedprice', 'sum'), ('l_quantity', 'ord'), ('l_shipdate', 'ord')) AS t(name, schemes) JOIN ("
       + " UNION ALL ".join(f"SELECT '{x}' AS name, count({x}) AS n, CAST(min({x}) AS BIGINT) AS lo, CAST(max({x}) AS BIGINT) AS hi FROM x_lineitem" for x in ("l_discount", "l_extendedprice", "l_quantity", "l_shipdate")) + ") USING (name)")
def schemes_from_queries(spark, sf_dir):
    """Operations profiled from a query, the schemes chosen for them, and the values of the table that they have to hold: how many, and from where to where."""
    from veil import profile
    from veil.workloads.h22 import H

    found = profile.from_queries([H["h6"][0]])
    chosen = spark.createDataFrame([(n, ",".join(profile.schemes(ops))) for n, ops in sorted(found.items())], "name string, schemes string")
    each = F.array(*(F.struct(F.lit(n).alias("name"), F.col(n).cast("bigint").alias("v")) for n in sorted(found)))
    values = logical(spark, sf_dir, "lineitem").select(F.explode(each).alias("x")).groupBy("x.name").agg(F.count("x.v").alias("n"), F.min("x.v").alias("lo"), F.max("x.v").alias("hi"))
    return chosen.join(values, "name")


@query("SELECT e_type, count(*) AS n, CAST(sum(e_value) AS BIGINT) AS total, CAST(sum(e_value * e_value) AS BIGINT) AS squares, round((sum(e_value * e_value) - CAST(sum(e_value) AS DOUBLE) * sum(e_value) / count(*)) / count(*), 3) AS variance FROM x_events GROUP BY 1")
def variance(spark, sf_dir):
    """Variances need the square as a column of its own at set-up; both sums are masked, the rest is the client's."""
    d = logical(spark, sf_dir, "events")
    i = lambda k: F.col("e_id") + (k << 48)
    d = written(spark, d.select("e_type", "e_id", masksum.masked(F.col("e_value"), i(1), KEY).alias("v"), masksum.masked(F.col("e_value") * F.col("e_value"), i(2), KEY).alias("w")), "squares")
    v = d.groupBy("e_type").agg(F.count("*").alias("n"), sum64(F.col("v")).alias("v"), sum64(F.col("w")).alias("w"))
    m = A.edges(d, ["e_type"], "e_id", {"k": F.lit(1)}, Features())
    mask = lambda k: sum64(mul64(prf(F.col("id") + (k << 48), KEY), F.col("k")))
    d = v.join(m.groupBy("e_type").agg(mask(1).alias("a"), mask(2).alias("b")), "e_type")
    d = d.select("e_type", "n", sub64(F.col("v"), F.col("a")).alias("total"), sub64(F.col("w"), F.col("b")).alias("squares"))
    mean = (F.col("squares") - F.col("total").cast("double") * F.col("total") / F.col("n")) / F.col("n")
    return d.withColumn("variance", F.round(mean, 3))
