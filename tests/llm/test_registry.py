import re

import __spark_entry__
import corpus_pipeline
from keytide.llm import registry


def test_each_operator_has_one_query():
    numbers = [int(m[1]) for m in (re.match(r"op(\d+)_", n) for n in registry.QUERIES) if m]
    assert sorted(numbers) == list(range(1, 11)) and set(registry.ORACLES) <= set(registry.QUERIES)


def test_stages_stand_in_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "line dedup", "near duplicates", "source mix", "piece ids"]


def test_oracles_are_sql_text():
    assert all(isinstance(sql, str) for sql in __spark_entry__.oracle_sql().values())
