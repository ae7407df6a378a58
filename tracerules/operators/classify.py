"""Extension: predictors of a keyword from the other items, and their measures on a hashed split."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.ml.classification import DecisionTreeClassifier, LinearSVC, MultilayerPerceptronClassifier
from pyspark.ml.clustering import KMeans
from pyspark.ml.functions import array_to_vector
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracerules.operators import mining
from tracerules.operators.encode import Encoded
from tracerules.operators.held import held
from tracerules.operators.prune import prune
from tracerules.operators.rules import generate_rules
from tracerules.spec import DEFAULT, Config


#: Rules that one row may be tested against.
MOST_RULES = 10_000


def is_held_out(job: Column) -> Column:
    """A quarter of the jobs, by the first digit of the hash of the job's name."""
    return F.substring(F.md5(job.cast("string").cast("binary")), 1, 1).isin("0", "1", "2", "3")


def labelled(enc: Encoded, keyword: str) -> DataFrame:
    """tid, items without the keyword and its sister items, label, and whether the row is held out."""
    feature = keyword.split(" = ")[0]
    sisters = [i for i, x in enumerate(enc.names) if x.split(" = ")[0] == feature]
    items = F.array_except("items", F.array(*map(F.lit, sisters)))
    return enc.tx.select("tid", items.alias("items"), F.array_contains("items", enc.id_of(keyword)).cast("double").alias("label"), is_held_out(F.col("tid")).alias("held_out"))


def vectors(rows: DataFrame, n: int) -> DataFrame:
    has = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.array_contains("items", i).cast("double"))
    return rows.withColumn("features", array_to_vector(has))


def quality(rows: DataFrame, prediction: str = "prediction") -> DataFrame:
    """Precision, recall and F1 of rows with label and prediction."""
    hit = F.sum((F.col("label") * F.col(prediction)))
    counts = rows.agg(hit.alias("tp"), F.sum("label").alias("p"), F.sum(prediction).alias("said"), F.count(F.lit(1)).alias("n"))
    d = lambda a, b: F.coalesce(F.try_divide(F.col(a), F.col(b)), F.lit(0.0))
    return counts.select("n", d("tp", "said").alias("precision"), d("tp", "p").alias("recall"), F.coalesce(F.try_divide(2 * F.col("tp"), F.col("p") + F.col("said")), F.lit(0.0)).alias("f1"))


def predict_by_rules(rows: DataFrame, rules: DataFrame, names: list[str]) -> DataFrame:
    """The keyword is foretold where any antecedent of the rules holds; the surest rule that does gives the confidence.

    Rules after pruning are few, and their number doesn't follow the jobs'; that is checked."""
    if rules.count() > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} rules: prune or raise the least support")
    number = F.create_map(*[F.lit(x) for i, item in enumerate(names) for x in (item, i)])
    all_rules = rules.agg(F.collect_list(F.struct(F.transform("antecedent", lambda x: number[x]).alias("ids"), "confidence")).alias("all_rules"))
    fit = F.filter("all_rules", lambda r: F.forall(r["ids"], lambda x: F.array_contains("items", x)))
    best = F.coalesce(F.array_max(F.transform(fit, lambda r: r["confidence"])), F.lit(0.0))
    return rows.join(F.broadcast(all_rules)).withColumn("confidence", best).withColumn("prediction", (F.col("confidence") > 0).cast("double")).drop("all_rules")


def cause_rules(enc: Encoded, keyword: str, known: Sequence[str], config: Config = DEFAULT) -> DataFrame:
    """Pruned rules from items of the features ``known`` when a job is submitted to the keyword, mined on the rows that are not held out."""
    use = [i for i, x in enumerate(enc.names) if x.split(" = ")[0] in known or x == keyword]
    train = held(enc.tx.where(~is_held_out(F.col("tid"))).select("tid", F.array_intersect("items", F.array(*map(F.lit, use))).alias("items")))
    own = replace(enc, tx=train, n=train.count())
    found = generate_rules(mining.named(mining.mine(own, config), enc.names), own.n, config, keyword)
    return prune(found, config).where(F.col("consequent") == F.array(F.lit(keyword)))


def evaluate_rules(m, keyword: str, known: Sequence[str]) -> DataFrame:
    """Precision, recall and F1 on the held-out rows."""
    causes = cause_rules(m.enc, keyword, known, m.config)
    return quality(predict_by_rules(labelled(m.enc, keyword).where("held_out"), causes, m.enc.names))


def _evaluate(m, keyword: str, learner) -> DataFrame:
    rows = vectors(labelled(m.enc, keyword), len(m.enc.names))
    return quality(learner.fit(rows.where(~F.col("held_out"))).transform(rows.where("held_out")))


def evaluate_tree(m, keyword: str) -> DataFrame:
    return _evaluate(m, keyword, DecisionTreeClassifier(maxDepth=5))


def evaluate_svm(m, keyword: str) -> DataFrame:
    return _evaluate(m, keyword, LinearSVC(maxIter=20))


def evaluate_perceptron(m, keyword: str) -> DataFrame:
    return _evaluate(m, keyword, MultilayerPerceptronClassifier(layers=[len(m.enc.names), 8, 2], maxIter=30, seed=1))


def evaluate_kmeans(m, keyword: str) -> DataFrame:
    """Share of the keyword in each cluster, the descriptive counterpart."""
    rows = vectors(labelled(m.enc, keyword), len(m.enc.names))
    found = KMeans(k=4, seed=1).fit(rows).transform(rows)
    return found.groupBy("prediction").agg(F.count(F.lit(1)).alias("n"), F.avg("label").alias("share"))
