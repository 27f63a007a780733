"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = ("q_support_fd", "q_support_lt_in_block", "q_rule_stats_batch", "q_g1", "q_g2", "q_violations_counted", "q_all_rules_minimal", "q_topk_diverse_an", "q_topk_diverse_tc", "q_topk_diverse_all", "q_topk_diverse_model", "q_topk_nodiv", "q_mine_then_greedy", "q_denial_constraints", "q_jd", "q_asof_join", "q_lineitem_scale")


def lineitem_space(spark, sf_dir, partitions=None):
    from pyspark.sql import functions as F

    from rulediv.operators.space import RuleSpace, constant, equality

    line = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(
        F.monotonically_increasing_id().alias("tid"), "l_returnflag", "l_linestatus", F.col("l_quantity").cast("int").alias("quantity"), (F.col("l_discount") * 100).cast("int").alias("discount"), (F.col("l_tax") * 100).cast("int").alias("tax"), F.year("l_shipdate").alias("year"), F.quarter("l_shipdate").alias("quarter"),
        F.when(F.col("l_quantity") > 40, "bulk").when(F.col("l_quantity") > 10, "some").otherwise("few").alias("lot"), F.when(F.month("l_shipdate") <= 6, 1).otherwise(2).alias("half"),
    )
    line = line.repartition(partitions) if partitions else line
    attrs = ("l_returnflag", "l_linestatus", "quantity", "discount", "tax", "year", "quarter", "lot", "half")
    return RuleSpace("lineitem", line, [equality(a) for a in attrs] + [constant("year", ">", 1995)], ["lot", "half", "l_linestatus", "l_returnflag"])


_model = {}


def lineitem_model(spark, sf_dir):
    """A relevance model with the published settings, from rules of a sample of 20,000 rows and the tuples they find in violation. Trained before the mining that is timed, as in the reported experiment."""
    if sf_dir not in _model:
        import numpy as np

        from rulediv.functions import relevance as rel
        from rulediv.operators.mine import mine_training_rules
        from rulediv.operators.space import RuleSpace

        whole = lineitem_space(spark, sf_dir)
        sample = rel.sample_tuples(whole.frame, 20_000).cache()
        attrs = [c.name for c in whole.choices if c.op == "="]
        space = RuleSpace("lineitem", sample, whole.choices, whole.heads)
        found = mine_training_rules(space, 1000, 1, 0.3, 2)
        counted = space.errors([(f.body, f.head) for f in found])
        errors = np.array([counted[(f.body, f.head)][1] for f in found])
        edges = rel.attribute_edges(sample, attrs).union(rel.predicate_edges(sample, attrs, cap=2000)).collect()
        vectors = rel.train_graph_embedding(sorted((e["src"], f"{e['label'].rstrip('=')}=", e["dst"]) for e in edges), 100)
        rules = [f.rule for f in found]
        pairs, labels = rel.label_pairs(rel.make_pairs(len(rules), 1000, 1), errors)
        _model[sf_dir] = rel.RelevanceModel.fresh(rel.completed(vectors, rules), 100).fit(rules, pairs, labels)
    return _model[sf_dir]


def lineitem_mining(spark, sf_dir, partitions=None):
    """Top-10 diverse rules of the largest table by the full method: support, confidence and the learned model, all four measures with sampled coverage. Its size and the support ratio are as near to the reported experiment as the data allow."""
    from rulediv.operators.mine import SupportConfidence, WithModel, mine_topk_diverse
    from rulediv.workloads.common import all_measures

    space = lineitem_space(spark, sf_dir, partitions)
    rows = space.rows()
    relevance = WithModel(SupportConfidence(space.max_support()), lineitem_model(spark, sf_dir).score)
    return mine_topk_diverse(space, 10, max(1, int(1e-6 * rows * rows)), 0.75, 1 / 3, relevance, all_measures(space, 10, 4), 3).to_df(spark)


def main() -> None:
    from pyspark.sql import SparkSession

    cpus, sf_dir = os.environ.get("BENCH_CPUS", "8"), os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("rulediv-bench")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", "/tmp/rulediv-bench/checkpoints").config("spark.sql.warehouse.dir", "/tmp/rulediv-bench/warehouse")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from rulediv import registry

    known = dict(registry.queries())
    known["q_violations_counted"] = known["q_detect_set"]
    known["q_lineitem_scale"] = lineitem_mining
    lineitem_model(spark, sf_dir)
    known["q_support_fd"](spark, sf_dir).count()  # start-up and code generation are not what is measured
    took = {}
    for name in HEADLINE:
        began = time.time()
        known[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
        spark.catalog.clearCache()
    print(json.dumps({"metric": "total time of headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir)}))


if __name__ == "__main__":
    main()
