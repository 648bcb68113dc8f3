"""Registered queries against their SQL on small tables of awkward rows."""

import duckdb
import pytest

from mixspark.llm.oracles import ORACLES
from mixspark.llm.queries import QUERIES

ITEM = "If Maria buys 12 apples for 3 dollars each and later sells 5 of them to Peter for 4 dollars each then how much money does Maria have left"
OTHER = ITEM.replace("Maria", "Julia").replace("Peter", "Oscar").replace("12", "40").replace(" 3 ", " 7 ").replace(" 5 ", " 9 ")
DOCUMENTS = "doc_id long, text string, lang string, source string, n_chars long, item_id string, shard double"
TEXTS = [
    None, "", " ", "one", "ONE", "one two", "same text again and again", "same text again and again", ITEM, OTHER, ITEM + ". " + OTHER, OTHER + ". " + OTHER.replace("Julia", "Anna").replace("40", "50"),
    "x " * 300 + ITEM, ITEM.replace("does Maria", "does Robert").replace("Maria buys", "Julia buys"), "so what is love now", "word " * 3000, " ".join(ITEM.split()[:14]) + " cut", "é ü 中文 🙂", "5 km and 12kg or 3,5 mg",
]


def tables(spark, folder, docs=None, messages=None):
    """The tables of the queries under test, as files."""
    rows = [(i, t, "en", None if i % 4 == 0 else "hot" if i % 3 else "s", 1, "clash", 0.5) for i, t in enumerate(TEXTS if docs is None else docs)]
    frames = {
        "documents": spark.createDataFrame(rows, DOCUMENTS),
        "benchmark": spark.createDataFrame([(1, ITEM), (2, "what is love"), (3, None), (4, ""), (5, ITEM), (6, "12 km")], "item_id long, text string"),
        "conversations": spark.createDataFrame(messages or [], "conv_id long, turn long, role string, text string, call_id string"),
    }
    for name, frame in frames.items():
        frame.coalesce(1).write.parquet(str(folder / f"{name}.parquet"))
    return str(folder)


def by_sql(folder, name):
    with duckdb.connect() as db:
        for t in ("documents", "benchmark", "conversations"):
            db.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{folder}/{t}.parquet/*.parquet')")
        found = db.execute(ORACLES[name])
        return sorted(map(repr, (dict(sorted(zip([c[0] for c in found.description], r, strict=True))) for r in found.fetchall())))


def by_spark(spark, folder, name):
    return sorted(repr(dict(sorted(r.asDict().items()))) for r in QUERIES[name](spark, folder).collect())


MESSAGES = [
    (1, 0, "user", 'say "hi"\n\\', "c"), (1, 1, "assistant", "hi", "c"), (1, 2, "user", None, "c"), (1, 3, "assistant", None, "c"), (2, 0, "user", "a", "c"), (2, 0, "user", "b", "c"), (2, 1, "assistant", "x", "c"),
    (3, 0, "user", "", "c"), (3, 1, "assistant", "z", "c"), (3, 1, "assistant", "y", "c"), (4, 7, "assistant", "lone", "c"), (None, 0, "user", "a", "c"), (None, 1, "assistant", "b", "c"), (5, None, "user", "n", "c"),
    (5, None, "assistant", "m", "c"), (None, None, None, None, None), (6, 0, "system", "rules", "c"), (6, 1, "user", "long " * 5000, "c"), (7, 0, "user", "é中🙂", "c"),
]


@pytest.mark.parametrize("name", ["op2_tool_calls", "op3_decontamination", "op6_minhash", "op9_sharding"])
def test_awkward_rows(spark, tmp_path, name):
    folder = tables(spark, tmp_path, messages=MESSAGES)
    found = by_spark(spark, folder, name)
    assert found == by_sql(folder, name) and found


@pytest.mark.parametrize("name", [n for n in QUERIES if n not in ("op7_neighbours", "op8_toxicity", "op10_quality")])
def test_empty_tables_give_no_rows(spark, tmp_path, name):
    assert by_spark(spark, tables(spark, tmp_path, docs=[]), name) == []
