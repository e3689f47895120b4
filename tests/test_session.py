from treematch.operators.members import flags
from treematch.plans.carriers import stored
from treematch.plans.workloads import MORE
from treematch.session import SETTINGS, tuned


def test_documents_are_exchanged_once_per_join_side(spark):
    small = "spark.sql.autoBroadcastJoinThreshold"
    before = {k: spark.conf.get(k) for k in (*SETTINGS, small)}
    spark.conf.set(small, "-1")  # as with tables too large to broadcast
    nodes = stored("pages", spark, "/root/testdata/sf0.001")
    p = MORE["x_repeated_label"][1]

    def exchanges():
        plan = flags(nodes, p)._jdf.queryExecution().executedPlan().toString()
        return plan.count("Exchange hashpartitioning"), plan

    plain, _ = exchanges()
    try:
        tuned(spark)
        fewer, plan = exchanges()
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert fewer < plain and "REPARTITION_BY_COL" in plan and "ENSURE_REQUIREMENTS" not in plan
