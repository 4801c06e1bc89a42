"""Line dedup runs no Python in its tasks, and joins torn groups as all pairs would."""

from hetgrid.llm import candidates, common, line_dedup

from .test_candidates import torn_groups
from .test_documents import brute_components


def test_torn_groups_of_lines_without_python_in_any_plan(spark, monkeypatch):
    plans = []

    def cut(df, name):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return common.cut(df, name)

    monkeypatch.setattr(line_dedup, "cut", cut)
    monkeypatch.setattr(candidates, "cut", cut)
    texts = torn_groups(33)
    judged = line_dedup.judge_lines(spark.createDataFrame(list(texts.items()), "doc_id long, text string").coalesce(1))
    got = {r["doc_id"]: r["first_doc_id"] for r in judged.collect()}
    plans.append(judged._jdf.queryExecution().executedPlan().toString())
    assert len(plans) > 10
    assert not [p for p in plans if "InArrow" in p or "InPandas" in p or "EvalPython" in p]
    assert got == brute_components({i: {t[k : k + 5] for k in range(len(t) - 4)} for i, t in texts.items()}, 80)
