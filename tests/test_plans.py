"""Plans: filters and columns reach the scan, and nothing orders a whole trace in one task."""

import re
from pathlib import Path

from patternlens.operators import sampling as S
from patternlens.plans import scenarios as P
from patternlens.sources.tables import table
from tests.conftest import SMALL


def plan(df) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_filters_and_columns_are_pushed(spark):
    p = plan(table(spark, SMALL, "events").where("user_id < 50").groupBy("event_type").count())
    assert "LessThan(user_id,50)" in p
    assert re.search(r"ReadSchema: struct<user_id:bigint,event_type:string>", p)
    p = plan(S.per_sample(P.events_rows(spark, SMALL)))
    assert "props" not in p


def test_topology_is_broadcast(spark):
    assert "BroadcastHashJoin" in plan(P.rack_groups(spark, SMALL))


def test_operators_do_not_order_without_a_partition():
    for f in (Path(__file__).parent.parent / "patternlens" / "operators").glob("*.py"):
        assert not re.search(r"(?<!\.)\bW\.orderBy|Window\.orderBy", f.read_text()), f


def test_the_engine_does_not_import_the_corpus_operators():
    root = Path(__file__).parent.parent / "patternlens"
    for f in root.rglob("*.py"):
        if "llm" not in f.parts:
            assert "patternlens.llm" not in f.read_text(), f
