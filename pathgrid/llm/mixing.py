"""Mixing sources to target weights by Poisson replication, in DataFrame operations only.

A source with target weight w and size c (characters) is to be seen w * total / c times. Each document draws
its number of copies from a Poisson distribution of that mean, by inverting it at a number hashed from the
seed, its id and its text. A mean above ``MOST_RATE`` is cut into equal parts that are not, each drawn at a
number of its own: the sum of independent draws has the same distribution. Copies are exploded and all rows are
put in an order hashed from the copy.

Defined results: null text has size 0; a source of size 0 gets no copies; null sources are one source;
repeated rows draw the same number; columns named ``replica`` and
``mix_key`` are replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgrid.runtime import checkpointed

MOST_RATE = 500.0  # of one draw; exp(-rate) must not vanish
MOST_BROADCAST = 100_000  # sources; a row of the rate table is its name and a short array


def uniform_sql(key: str) -> str:
    """A number above 0 and below 1 from the first 52 bits of an md5, in Spark SQL."""
    return f"(CAST(conv(substr(md5({key}), 1, 13), 16, 10) AS DOUBLE) + 0.5D) / 4503599627370496.0D"


def rates(docs: DataFrame, targets: dict[str, float] | None = None, power: float = 0.5) -> DataFrame:
    """source, rate, parts (draws of a document), cdf (of one draw). Without ``targets`` weights are sizes to ``power``; sources not in targets get 0."""
    own = docs.groupBy("source").agg(F.sum(F.coalesce(F.length("text"), F.lit(0)).cast("long")).cast("double").alias("size"))
    if targets is None:
        weighted = own.withColumn("weight", F.sqrt("size") if power == 0.5 else F.pow("size", F.lit(power)))
    else:
        pairs = [x for k, v in targets.items() for x in (F.lit(k), F.lit(float(v)))]
        given = F.create_map(*pairs) if pairs else F.expr("map('', 0D)")
        weighted = own.withColumn("weight", F.when(F.col("source").isNotNull(), F.coalesce(F.try_element_at(given, F.coalesce("source", F.lit(""))), F.lit(0.0))).otherwise(0.0))
    weighted = weighted.withColumn("weight", F.when(F.col("size") > 0, F.col("weight")).otherwise(0.0))
    total = weighted.agg(F.sum("size").alias("__size"), F.sum("weight").alias("__weight"))
    rate = F.when((F.col("size") > 0) & (F.col("__weight") > 0), F.col("weight") / F.col("__weight") * F.col("__size") / F.col("size")).otherwise(0.0)
    found = weighted.crossJoin(F.broadcast(total)).select("source", rate.alias("rate"))
    found = found.withColumn("parts", F.greatest(F.lit(1), F.ceil(F.col("rate") / MOST_RATE).cast("int"))).withColumn("__part", F.col("rate") / F.col("parts"))
    cdf = F.expr(
        """aggregate(sequence(1, CAST(ceil(__part + 12 * sqrt(__part) + 30) AS INT)),
             named_struct('p', exp(-__part), 'c', array(exp(-__part))),
             (s, k) -> named_struct('p', s.p * __part / k, 'c', concat(s.c, array(element_at(s.c, -1) + s.p * __part / k))),
             s -> s.c)"""
    )
    return found.withColumn("cdf", cdf).drop("__part")


def mix_sources(docs: DataFrame, targets: dict[str, float] | None = None, power: float = 0.5, seed: str = "mix-1") -> DataFrame:
    """The documents' columns, ``replica`` from 1 and ``mix_key``, by which every partition is ordered.

    The rate table is broadcast if it has at most ``MOST_BROADCAST`` rows, which is counted first; a larger
    one is joined by source and one of 64 salts, so a source that holds a third of all rows is spread.
    """
    plain = docs.drop(*[c for c in docs.columns if c.lower() in ("replica", "mix_key")])
    table = checkpointed(rates(plain, targets, power)).select(F.col("source").alias("__source"), F.col("parts").alias("__parts"), F.col("cdf").alias("__cdf"))
    identity = f"concat_ws('|', '{seed}', coalesce(CAST(doc_id AS STRING), ''), md5(CAST(coalesce(text, '') AS BINARY)))"
    keyed = plain.withColumn("__identity", F.expr(identity))
    same = F.col("source").eqNullSafe(F.col("__source"))
    if table.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST:
        joined = keyed.join(F.broadcast(table), same)
    else:
        salted = table.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(63))))
        joined = keyed.withColumn("__of", F.pmod(F.xxhash64("__identity"), F.lit(64)).cast("int")).join(salted, same & (F.col("__of") == F.col("__salt")))
    others = uniform_sql("concat_ws('|', __identity, 'part', CAST(i AS STRING))")
    more = f"aggregate(transform(sequence(2, greatest(2, __parts)), i -> {others}), 0, (s, u) -> s + size(filter(__cdf, c -> c < u)))"
    drawn = joined.withColumn("__u", F.expr(uniform_sql("__identity"))).withColumn("__n", F.expr(f"size(filter(__cdf, c -> c < __u)) + IF(__parts = 1, 0, {more})"))
    copies = drawn.where("__n > 0").withColumn("replica", F.explode(F.expr("sequence(1, __n)")))
    keys = copies.withColumn("mix_key", F.expr("substr(md5(concat_ws('|', __identity, CAST(replica AS STRING))), 1, 16)"))
    return keys.select(*plain.columns, "replica", "mix_key").repartition("mix_key").sortWithinPartitions("mix_key")


SQL = """
WITH sized AS (
  SELECT source, CAST(sum(coalesce(length(text), 0)) AS DOUBLE) AS size FROM documents GROUP BY source
), weighted AS (
  SELECT source, size, CASE WHEN size > 0 THEN sqrt(size) ELSE 0 END AS weight FROM sized
), rated AS (
  SELECT source, CASE WHEN size > 0 THEN weight / (SELECT sum(weight) FROM weighted) * (SELECT sum(size) FROM weighted) / size ELSE 0 END AS rate
  FROM weighted
), steps AS (
  SELECT source, rate, k FROM rated, range(0, 200) t(k) WHERE k <= ceil(rate + 12 * sqrt(rate) + 30)
), masses AS (
  SELECT source, k, CASE WHEN rate = 0 THEN CASE WHEN k = 0 THEN 1.0 ELSE 0.0 END ELSE exp(-rate + k * ln(rate) - lgamma(k + 1)) END AS p FROM steps
), cdf AS (
  SELECT source, k, sum(p) OVER (PARTITION BY source ORDER BY k) AS c FROM masses
), drawn AS (
  SELECT d.*, concat_ws('|', 'mix-1', coalesce(CAST(doc_id AS VARCHAR), ''), md5(coalesce(text, ''))) AS ident FROM documents d
), counted AS (
  SELECT d.doc_id, d.text, d.lang, d.source, d.n_chars, d.ident,
    (SELECT count(*) FROM cdf c WHERE c.source IS NOT DISTINCT FROM d.source
       AND c.c < (CAST(CAST('0x' || substr(md5(d.ident), 1, 13) AS UBIGINT) AS DOUBLE) + 0.5) / 4503599627370496.0) AS n
  FROM drawn d
)
SELECT doc_id, text, lang, source, n_chars, CAST(r AS INTEGER) AS replica, substr(md5(concat_ws('|', ident, CAST(r AS VARCHAR))), 1, 16) AS mix_key
FROM counted, unnest(range(1, n + 1)) t(r)
"""
