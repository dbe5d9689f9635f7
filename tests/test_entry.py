import ast
import os
import re

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_flagship(spark):
    import __spark_entry__ as e

    row = e.entry(spark).selectExpr("count(*) AS n", "sum(w) AS s").first()
    assert (row["n"], row["s"]) == (1500, 20494637)


def test_every_oracle_has_a_query():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_nothing_outside_imports_the_training_data_operators():
    for top, _, names in os.walk(os.path.join(ROOT, "semipath")):
        if os.path.basename(top) != "llm":
            for name in (n for n in names if n.endswith(".py")):
                tree = ast.parse(open(os.path.join(top, name)).read())
                for node in ast.walk(tree):
                    if isinstance(node, (ast.Import, ast.ImportFrom)):
                        assert not re.search(r"\bllm\b", ast.unparse(node)), name
