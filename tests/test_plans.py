"""Plans: what is read, and what must not appear."""

from jsonshape.operators import typebag
from jsonshape.plans import workloads


def executed(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_only_needed_columns_are_read(spark, sf):
    docs, _ = typebag.parse(workloads.single_type(spark, sf))
    plan = executed(typebag.build(docs, depth=1))
    assert "ReadSchema: struct<props:string>" in plan.replace("event_id:bigint,", "")
    assert "user_id" not in plan and plan.count("Exchange hashpartitioning") == 1


def test_no_nested_loops(spark, sf):
    from jsonshape.operators import bicluster, features
    from jsonshape.plans import discover

    bag = discover.bag_of(workloads.optional_blowup(spark, sf))
    vecs = features.vectors(features.instances(typebag.rows(bag), [], discover.FULL))
    for df in (vecs, bicluster.maximal(vecs)):
        plan = executed(df)
        assert "Cartesian" not in plan and "NestedLoop" not in plan and "Python" not in plan
