"""Evaluation metrics: per-query scores, deltas between two stacks, sampling corrections, expert pooling, agreement."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.plans.registry import query
from evalpipe.sources.tables import small, table
from evalpipe.sources.traces import L_SQL, STACKS_SQL, orders_trace, rated_documents, two_stacks


#: Weights by place of the kind `table`; places beyond it weigh nothing.
WEIGHT_TABLE = (1.0, 0.7, 0.5, 0.4, 0.3, 0.2, 0.1)


def position_weight(rank: Column, kind: str = "reciprocal", rho: float = 0.8, table: tuple[float, ...] = WEIGHT_TABLE) -> Column:
    """Weights that fall with the rank: reciprocal, log_discount, geometric, of a table, or uniform for comparison."""
    r = rank.cast("double")
    if kind == "table":
        return F.coalesce(F.try_element_at(F.array(*[F.lit(float(x)) for x in table]), rank.cast("int")), F.lit(0.0))
    return {"reciprocal": lambda: 1 / r, "log_discount": lambda: 1 / F.log2(r + 1), "geometric": lambda: F.pow(F.lit(rho), r - 1), "uniform": lambda: F.lit(1.0)}[kind]()


def per_query_score(results: DataFrame, ratings: DataFrame, weight: str = "reciprocal", missing: str = "drop") -> DataFrame:
    """Sum of weight times rating by query and stack. missing: drop, zero, mean (of the query and stack) or renormalise."""
    x = results.join(ratings, "result_id", "left").withColumn("w", position_weight(F.col("rank"), weight))
    have = F.col("rating").isNotNull()
    total = F.sum(F.when(have, F.col("w") * F.col("rating")))
    if missing == "mean":
        total = F.sum(F.col("w") * F.coalesce("rating", F.col("mean_rating")))
        x = x.withColumn("mean_rating", F.avg("rating").over(Window.partitionBy("query_id", "stack")))
    elif missing == "renormalise":
        total = total / F.sum(F.when(have, F.col("w"))) * F.sum("w")
    score = F.coalesce(total, F.lit(0.0)) if missing == "zero" else total
    return x.groupBy("query_id", "stack").agg(score.alias("score"), F.count("rating").alias("rated"), F.count("*").alias("results"))


def delta_score(scores: DataFrame) -> DataFrame:
    part = lambda s: F.sum(F.when(F.col("stack") == s, F.col("score")))
    return scores.groupBy("query_id").agg(part("base").alias("base"), part("test").alias("test")).withColumn("delta", F.coalesce("test", F.lit(0.0)) - F.coalesce("base", F.lit(0.0)))


def query_weights(sample: DataFrame, population: DataFrame, strata: str) -> DataFrame:
    """Share of the population over share of the sample, by stratum."""
    n = sample.groupBy(strata).agg(F.count("*").alias("n"))
    m = population.groupBy(strata).agg(F.count("*").alias("m"))
    all_n, all_m = n.agg(F.sum("n").alias("all_n")), m.agg(F.sum("m").alias("all_m"))
    x = m.join(n, strata).join(F.broadcast(all_n)).join(F.broadcast(all_m))  # two one-row sides
    return x.select(strata, "n", "m", ((F.col("m") / F.col("all_m")) / (F.col("n") / F.col("all_n"))).alias("weight"))


def total_delta(deltas: DataFrame, weights: DataFrame | None = None, on: str = "stratum") -> DataFrame:
    """The weighted sum, and the weighted mean, of the queries' deltas."""
    x = deltas.withColumn("weight", F.lit(1.0)) if weights is None else deltas.join(small(weights.select(on, "weight"), 64 << 20), on)
    return x.agg(F.sum(F.col("weight") * F.col("delta")).alias("total_sum"), (F.sum(F.col("weight") * F.col("delta")) / F.sum("weight")).alias("total_mean"), F.count("*").alias("queries"))


def pool_experts(ratings: DataFrame, least: int = 1) -> DataFrame:
    return ratings.groupBy("result_id").agg(F.avg("rating").alias("rating"), F.count("rating").alias("experts"), F.stddev_samp("rating").alias("spread")).where(F.col("experts") >= least)


def sample_queries(df: DataFrame, strata: list[str], key: str, n: int, salt: str = "s") -> DataFrame:
    """The n rows of each stratum that a salted hash puts first: the same in every run and at every partitioning."""
    w = Window.partitionBy(*strata).orderBy(F.sha2(F.concat(F.lit(salt), F.col(key).cast("string")), 256), key)
    return df.withColumn("pick", F.row_number().over(w).cast("long")).where(F.col("pick") <= n)


def diff_stacks(results: DataFrame) -> DataFrame:
    """(query_id, result_id, base_rank, test_rank, change): added, removed, moved or same."""
    a = results.where("stack = 'base'").select("query_id", "result_id", F.col("rank").alias("base_rank"))
    b = results.where("stack = 'test'").select("query_id", "result_id", F.col("rank").alias("test_rank"))
    change = F.when(F.col("base_rank").isNull(), "added").when(F.col("test_rank").isNull(), "removed").when(F.col("base_rank") != F.col("test_rank"), "moved").otherwise("same")
    return a.join(b, ["query_id", "result_id"], "full_outer").withColumn("change", change)


def correlation(a: str, b: str) -> Column:
    """Pearson's correlation; null where one side doesn't vary."""
    return F.try_divide(F.covar_pop(a, b), F.stddev_pop(a) * F.stddev_pop(b))


def corr_sql(a: str, b: str) -> str:
    return f"covar_pop({a}, {b}) / nullif(stddev_pop({a}) * stddev_pop({b}), 0)"


def agreement(pairs: DataFrame, *by: str) -> DataFrame:
    """AI against expert labels (0 or 1, and an AI score): accuracy, precision, recall, F1, kappa, mean error, correlation."""
    yes = lambda a, e: F.sum(F.when((F.col("ai") == a) & (F.col("expert") == e), 1).otherwise(0))
    g = pairs.groupBy(*by).agg(F.count("*").alias("n"), yes(1, 1).alias("tp"), yes(1, 0).alias("fp"), yes(0, 1).alias("fn"), yes(0, 0).alias("tn"), F.avg(F.abs(F.col("score") - F.col("expert"))).alias("mae"), correlation("score", "expert").alias("pearson"))
    div = F.try_divide
    po = (F.col("tp") + F.col("tn")) / F.col("n")
    pe = ((F.col("tp") + F.col("fp")) * (F.col("tp") + F.col("fn")) + (F.col("fn") + F.col("tn")) * (F.col("fp") + F.col("tn"))) / (F.col("n") * F.col("n"))
    return g.select(*by, "n", F.round(po, 6).alias("accuracy"), F.round(div(F.col("tp"), F.col("tp") + F.col("fp")), 6).alias("precision"), F.round(div(F.col("tp"), F.col("tp") + F.col("fn")), 6).alias("recall"),
                    F.round(div(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")), 6).alias("f1"), F.round(div(po - pe, 1 - pe), 6).alias("kappa"), F.round("mae", 6).alias("mae"), F.round("pearson", 6).alias("pearson"))


FEATURES = ["log_chars", "punct_share", "digit_share", "upper_share", "mark_share"]


def features(docs: DataFrame, text: str = "text") -> DataFrame:
    """Cheap text features; shares are of all characters."""
    n = F.greatest(F.length(text), F.lit(1))
    share = lambda pattern: (F.length(text) - F.length(F.regexp_replace(text, pattern, ""))) / n
    return docs.withColumns({"log_chars": F.log(n + 1), "punct_share": share("[.,;:!?]"), "digit_share": share("[0-9]"), "upper_share": share("[A-Z]"), "mark_share": share("[#$%&*|!]")})


F_SQL = """(SELECT *, ln(greatest(length(text), 1) + 1) AS log_chars, (length(text) - length(regexp_replace(text, '[.,;:!?]', '', 'g'))) / greatest(length(text), 1) AS punct_share, (length(text) - length(regexp_replace(text, '[0-9]', '', 'g'))) / greatest(length(text), 1) AS digit_share,
 (length(text) - length(regexp_replace(text, '[A-Z]', '', 'g'))) / greatest(length(text), 1) AS upper_share, (length(text) - length(regexp_replace(text, '[#$%&*|!]', '', 'g'))) / greatest(length(text), 1) AS mark_share FROM documents)"""


def rate(featured: DataFrame) -> DataFrame:
    """The stand-in rater: a logistic of fixed weights."""
    z = 1.5 + 0.2 * F.col("log_chars") - 30.0 * F.col("mark_share") - 4.0 * F.col("upper_share")
    return featured.withColumn("score", 1 / (1 + F.exp(-z))).withColumn("ai", (F.col("score") >= 0.5).cast("int"))


RATED_SQL = f"(SELECT *, CAST(score >= 0.5 AS INTEGER) AS ai FROM (SELECT *, 1 / (1 + exp(-(1.5 + 0.2 * log_chars - 30.0 * mark_share - 4.0 * upper_share))) AS score FROM {F_SQL}))"
_AGREE = """count(*) AS n, round((tp + tn) / n, 6)"""


def agree_sql(by: str, source: str) -> str:
    return f"""SELECT {by}, n, round((tp + tn) / n, 6) AS accuracy, round(tp / nullif(tp + fp, 0), 6) AS precision, round(tp / nullif(tp + fn, 0), 6) AS recall, round(2 * tp / nullif(2 * tp + fp + fn, 0), 6) AS f1,
      round(((tp + tn) / n - pe) / nullif(1 - pe, 0), 6) AS kappa, round(mae, 6) AS mae, round(pearson, 6) AS pearson FROM (SELECT *, ((tp + fp) * (tp + fn) + (fn + tn) * (fp + tn)) / (n * n) AS pe FROM (
      SELECT {by}, count(*) AS n, CAST(count(*) FILTER (ai = 1 AND expert = 1) AS BIGINT) AS tp, CAST(count(*) FILTER (ai = 1 AND expert = 0) AS BIGINT) AS fp, CAST(count(*) FILTER (ai = 0 AND expert = 1) AS BIGINT) AS fn, CAST(count(*) FILTER (ai = 0 AND expert = 0) AS BIGINT) AS tn,
      avg(abs(score - expert)) AS mae, {corr_sql('score', 'expert')} AS pearson FROM {source} GROUP BY ALL))"""


def judged(spark, sf_dir) -> DataFrame:
    return rate(features(rated_documents(spark, sf_dir))).where("quality IS NOT NULL").withColumn("expert", F.col("quality").cast("int"))


_JUDGED_SQL = f"(SELECT r.*, CAST(l.quality AS INTEGER) AS expert, CAST(('0x' || substr(md5(CAST(r.doc_id AS VARCHAR)), 1, 6)) AS BIGINT) % 5 AS fold FROM {RATED_SQL} r JOIN labels l USING (doc_id) WHERE l.quality IS NOT NULL)"


def train_rater(pairs: DataFrame, label: str = "expert"):
    """A fitted rater: logistic regression over the features, in Spark ML."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import StandardScaler, VectorAssembler

    steps = [VectorAssembler(inputCols=FEATURES, outputCol="raw"), StandardScaler(inputCol="raw", outputCol="x"), LogisticRegression(featuresCol="x", labelCol=label, probabilityCol="p", predictionCol="fitted", maxIter=50)]
    return Pipeline(stages=steps).fit(pairs)


def folds(df: DataFrame, key: str, k: int = 5) -> DataFrame:
    return df.withColumn("fold", F.pmod(F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 6), 16, 10).cast("long"), F.lit(k)))


def _ratings(spark, sf_dir) -> DataFrame:
    return rated_documents(spark, sf_dir).select(F.col("doc_id").alias("result_id"), F.col("quality").cast("double").alias("rating"))


_SCORES = f"s AS ({STACKS_SQL}), x AS (SELECT s.*, CAST(l.quality AS DOUBLE) AS rating, 1.0 / rank AS w FROM s LEFT JOIN labels l ON s.result_id = l.doc_id), pq AS (SELECT query_id, stack, sum(w * rating) AS score, count(rating) AS rated, count(*) AS results FROM x GROUP BY ALL)"
DELTAS_SQL = f"{_SCORES}, d AS (SELECT query_id, sum(score) FILTER (stack = 'base') AS base, sum(score) FILTER (stack = 'test') AS test FROM pq GROUP BY ALL), dd AS (SELECT *, coalesce(test, 0) - coalesce(base, 0) AS delta FROM d)"


def _scores(spark, sf_dir, **kw) -> DataFrame:
    return per_query_score(two_stacks(spark, sf_dir), _ratings(spark, sf_dir), **kw)


@query("pq_per_query", f"WITH {_SCORES} SELECT query_id, stack, round(score, 6) AS score, rated, results FROM pq")
def pq_per_query(spark, sf_dir):
    return _scores(spark, sf_dir).withColumn("score", F.round("score", 6))


@query("pq_missing_policy", f"""WITH {_SCORES}, m AS (SELECT *, avg(rating) OVER (PARTITION BY query_id, stack) AS mean_rating FROM x)
  SELECT 'drop' AS policy, stack, round(sum(score), 4) AS total, count(score) AS n FROM pq GROUP BY ALL UNION ALL SELECT 'zero', stack, round(sum(coalesce(score, 0)), 4), count(*) FROM pq GROUP BY ALL
  UNION ALL SELECT 'mean', stack, round(sum(s), 4), count(s) FROM (SELECT query_id, stack, sum(w * coalesce(rating, mean_rating)) AS s FROM m GROUP BY ALL) GROUP BY ALL
  UNION ALL SELECT 'renormalise', stack, round(sum(s), 4), count(s) FROM (SELECT query_id, stack, sum(w * rating) / sum(w) FILTER (rating IS NOT NULL) * sum(w) AS s FROM x GROUP BY ALL) GROUP BY ALL""")
def pq_missing_policy(spark, sf_dir):
    out = None
    for p in ("drop", "zero", "mean", "renormalise"):
        x = _scores(spark, sf_dir, missing=p).groupBy(F.lit(p).alias("policy"), "stack").agg(F.round(F.sum("score"), 4).alias("total"), F.count("score").alias("n"))
        out = x if out is None else out.union(x)
    return out


@query("pq_delta", f"WITH {DELTAS_SQL} SELECT query_id, round(base, 6) AS base, round(test, 6) AS test, round(delta, 6) AS delta FROM dd")
def pq_delta(spark, sf_dir):
    return delta_score(_scores(spark, sf_dir)).select("query_id", *[F.round(c, 6).alias(c) for c in ("base", "test", "delta")])


WEIGHTS_SQL = "smp AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY sha256('s' || CAST(doc_id AS VARCHAR)), doc_id) AS pick FROM documents) WHERE pick <= 40), wt AS (SELECT p.lang AS stratum, n, m, (m / (SELECT count(*) FROM documents)) / (n / (SELECT count(*) FROM smp)) AS weight FROM (SELECT lang, count(*) AS m FROM documents GROUP BY ALL) p JOIN (SELECT lang, count(*) AS n FROM smp GROUP BY ALL) s USING (lang))"


def _weights(spark, sf_dir) -> DataFrame:
    d = table(spark, sf_dir, "documents", "doc_id", "lang").withColumnRenamed("lang", "stratum")
    return query_weights(sample_queries(d, ["stratum"], "doc_id", 40), d, "stratum")


@query("query_weights", f"WITH {WEIGHTS_SQL} SELECT stratum, n, m, round(weight, 6) AS weight FROM wt")
def q_query_weights(spark, sf_dir):
    return _weights(spark, sf_dir).withColumn("weight", F.round("weight", 6))


def documents_delta(spark, sf_dir) -> DataFrame:
    """The corrected total over trace P; a query's stratum is its language."""
    d = delta_score(_scores(spark, sf_dir)).withColumn("stratum", F.substring_index("query_id", "/", -1))
    return total_delta(d, _weights(spark, sf_dir))


@query("pq_total_delta", f"WITH {DELTAS_SQL}, {WEIGHTS_SQL} SELECT round(sum(weight * delta), 6) AS total_sum, round(sum(weight * delta) / sum(weight), 6) AS total_mean, count(*) AS queries FROM dd JOIN wt ON split_part(query_id, '/', 2) = stratum")
def pq_total_delta(spark, sf_dir):
    return documents_delta(spark, sf_dir).select(F.round("total_sum", 6).alias("total_sum"), F.round("total_mean", 6).alias("total_mean"), "queries")


@query("pq_weight_kinds", f"""WITH s AS ({STACKS_SQL}), x AS (SELECT rank, CAST(l.quality AS DOUBLE) AS r FROM s JOIN labels l ON s.result_id = l.doc_id)
  SELECT 'reciprocal' AS kind, round(sum(r / rank), 4) AS total FROM x UNION ALL SELECT 'log_discount', round(sum(r / log2(rank + 1)), 4) FROM x UNION ALL SELECT 'geometric', round(sum(r * pow(0.8, rank - 1)), 4) FROM x UNION ALL SELECT 'uniform', round(sum(r), 4) FROM x
  UNION ALL SELECT 'table', round(sum(r * coalesce([1.0, 0.7, 0.5, 0.4, 0.3, 0.2, 0.1][rank], 0)), 4) FROM x""")
def pq_weight_kinds(spark, sf_dir):
    x = two_stacks(spark, sf_dir).join(_ratings(spark, sf_dir), "result_id")
    out = None
    for k in ("reciprocal", "log_discount", "geometric", "uniform", "table"):
        y = x.agg(F.round(F.sum(F.col("rating") * position_weight(F.col("rank"), k)), 4).alias("total")).select(F.lit(k).alias("kind"), "total")
        out = y if out is None else out.union(y)
    return out


@query("expert_pool", "SELECT l_partkey AS result_id, round(avg(l_discount * 10), 6) AS rating, count(*) AS experts, round(stddev_samp(l_discount * 10), 6) AS spread FROM lineitem GROUP BY ALL HAVING count(*) >= 2")
def expert_pool(spark, sf_dir):
    r = table(spark, sf_dir, "lineitem", "l_partkey", "l_discount").select(F.col("l_partkey").alias("result_id"), (F.col("l_discount") * 10).alias("rating"))
    return pool_experts(r, 2).select("result_id", F.round("rating", 6).alias("rating"), "experts", F.round("spread", 6).alias("spread"))


@query("query_sample", "SELECT doc_id, lang, pick FROM (SELECT doc_id, lang, row_number() OVER (PARTITION BY lang ORDER BY sha256('s' || CAST(doc_id AS VARCHAR)), doc_id) AS pick FROM documents) WHERE pick <= 25")
def query_sample(spark, sf_dir):
    return sample_queries(table(spark, sf_dir, "documents", "doc_id", "lang"), ["lang"], "doc_id", 25)


def extract_result(pages: DataFrame) -> DataFrame:
    """Structured records from raw pages, in SQL functions."""
    body = F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", ""), r"<[^>]*>", "")
    return pages.select("page_id", F.regexp_extract("url", r"//([^/?#]+)", 1).alias("host"), F.regexp_extract("url", r"//[^/?#]+([^?#]*)", 1).alias("path"), F.regexp_extract("html", r"<title>([^<]*)</title>", 1).alias("title"),
                        F.size(F.regexp_extract_all("html", F.lit("<a href="), F.lit(0))).cast("long").alias("n_links"), F.length(body).cast("long").alias("text_len"))


@query("scrape_pages", r"""SELECT page_id, regexp_extract(url, '//([^/?#]+)', 1) AS host, regexp_extract(url, '//[^/?#]+([^?#]*)', 1) AS path, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, CAST(len(regexp_extract_all(html, '<a href=')) AS BIGINT) AS n_links,
  CAST(length(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', '', 'g'), '<[^>]*>', '', 'g')) AS BIGINT) AS text_len FROM pages""")
def scrape_pages(spark, sf_dir):
    return extract_result(table(spark, sf_dir, "pages"))


_DIFF = f"s AS ({STACKS_SQL}), df AS (SELECT coalesce(a.query_id, b.query_id) AS query_id, coalesce(a.result_id, b.result_id) AS result_id, a.rank AS base_rank, b.rank AS test_rank, CASE WHEN a.rank IS NULL THEN 'added' WHEN b.rank IS NULL THEN 'removed' WHEN a.rank <> b.rank THEN 'moved' ELSE 'same' END AS change FROM (SELECT * FROM s WHERE stack = 'base') a FULL JOIN (SELECT * FROM s WHERE stack = 'test') b ON a.query_id = b.query_id AND a.result_id = b.result_id)"


@query("stack_diff", f"WITH {_DIFF} SELECT * FROM df")
def stack_diff(spark, sf_dir):
    return diff_stacks(two_stacks(spark, sf_dir))


@query("stack_diff_changed", f"WITH {_DIFF}, {_SCORES.removeprefix('s AS (' + STACKS_SQL + '), ')} SELECT stack, count(*) AS queries, round(sum(score), 4) AS total FROM pq WHERE query_id IN (SELECT query_id FROM df WHERE change <> 'same') GROUP BY ALL")
def stack_diff_changed(spark, sf_dir):
    r = two_stacks(spark, sf_dir)
    changed = diff_stacks(r).where("change != 'same'").select("query_id").distinct()
    return _scores(spark, sf_dir).join(changed, "query_id", "left_semi").groupBy("stack").agg(F.count("*").alias("queries"), F.round(F.sum("score"), 4).alias("total"))


@query("page_rollup", "SELECT lang, source, count(*) AS n, round(avg(CAST(quality AS DOUBLE)), 6) AS rating, CAST(grouping(lang, source) AS BIGINT) AS level FROM documents JOIN labels USING (doc_id) GROUP BY ROLLUP (lang, source)")
def page_rollup(spark, sf_dir):
    """Element ratings rolled up: by language and source, by language, over all."""
    x = rated_documents(spark, sf_dir).where("quality IS NOT NULL")
    return x.rollup("lang", "source").agg(F.count("*").alias("n"), F.round(F.avg(F.col("quality").cast("double")), 6).alias("rating"), F.grouping_id().alias("level"))


@query("topn_results", "SELECT source, doc_id, n_chars, rank FROM (SELECT source, doc_id, n_chars, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS rank FROM documents) WHERE rank <= 10")
def topn_results(spark, sf_dir):
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    return table(spark, sf_dir, "documents", "doc_id", "source", "n_chars").select("source", "doc_id", "n_chars", F.row_number().over(w).cast("long").alias("rank")).where("rank <= 10")


@query("metric_daily", f"WITH r AS ({L_SQL}) SELECT t // 86400000000 AS day, rater_id, count(DISTINCT workflow_id) AS queries, round(sum(service_seconds / 50), 6) AS score FROM r GROUP BY ALL")
def metric_daily(spark, sf_dir):
    r = orders_trace(spark, sf_dir)
    return r.groupBy(F.floor(F.col("t") / F.lit(86_400_000_000)).cast("long").alias("day"), "rater_id").agg(F.countDistinct("workflow_id").alias("queries"), F.round(F.sum(F.col("service_seconds") / 50), 6).alias("score"))


@query("rater_agreement", agree_sql("lang", _JUDGED_SQL))
def rater_agreement(spark, sf_dir):
    return agreement(judged(spark, sf_dir), "lang")


@query("rater_agreement_folds", agree_sql("fold", _JUDGED_SQL))
def rater_agreement_folds(spark, sf_dir):
    return agreement(folds(judged(spark, sf_dir), "doc_id"), "fold")


@query("doc_features", f"SELECT doc_id, round(log_chars, 6) AS log_chars, round(punct_share, 6) AS punct_share, round(digit_share, 6) AS digit_share, round(upper_share, 6) AS upper_share, round(mark_share, 6) AS mark_share FROM {F_SQL}")
def doc_features(spark, sf_dir):
    return features(table(spark, sf_dir, "documents", "doc_id", "text")).select("doc_id", *[F.round(c, 6).alias(c) for c in FEATURES])


@query("train_rater")
def q_train_rater(spark, sf_dir):
    """The fitted rater against the experts on the fold it hasn't seen."""
    x = folds(judged(spark, sf_dir), "doc_id").drop("score", "ai")
    m = train_rater(x.where("fold != 0"))
    from pyspark.ml.functions import vector_to_array

    y = m.transform(x.where("fold = 0")).withColumn("score", vector_to_array("p")[1]).withColumn("ai", F.col("fitted").cast("int"))
    return agreement(y, "fold")
