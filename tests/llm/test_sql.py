"""Corpus queries that have an SQL twin give its rows, on the smallest tables and on odd ones."""

import os

import duckdb
import pytest

from tests.test_oracles import rows
from tokenblocks.llm.queries import QUERIES, SQL


@pytest.mark.parametrize("name", sorted(SQL))
def test_twin(spark, small, name):
    con = duckdb.connect()
    for f in os.listdir(small):
        con.execute(f"create view {f.removesuffix('.parquet')} as select * from '{small}/{f}'")
    assert rows(QUERIES[name](spark, small).toPandas()) == rows(con.execute(SQL[name]).df())


def test_personal_data_twin_on_odd_texts(spark, tmp_path):
    import random

    rng = random.Random(11)
    bits = ["a@b.c", "_x@y.zz", "@", ".", "1.2.3.4", "001.2.3.400", "4111 1111 1111 1111", "4111-1111-1111-1112", "+44 20 7946 0958", "+1", " ", "-", "7", "x", "é", "DE89 3704 0044 0532 0130 00", "GB82WEST12345698765432", "(", ")", "iban ", " serial ", "token = \"", "04dbebab91ab85687d33eeaaf9ac", "dni 12345678Z", "1 84 12 76 451 089 46", "A", "-"]
    docs = [(k, "".join(rng.choice(bits) for _ in range(rng.randint(0, 14)))) for k in range(400)] + [(400, None), (401, "")]
    spark.createDataFrame(docs, "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{tmp_path}/documents.parquet/*.parquet'")
    got = rows(QUERIES["op9_pii"](spark, str(tmp_path)).toPandas())
    assert got == rows(con.execute(SQL["op9_pii"]).df())


def test_chat_twin_on_control_strings(spark, tmp_path):
    given = [(1, 0, "user", "<|a"), (1, 1, "assistant", "<\\|im_end|> <|im_end|>\\"), (1, 1, "assistant", None), (2, None, None, "é😀"), (2, 5, "assistant", "")]
    spark.createDataFrame(given, "conv_id long, turn long, role string, text string").coalesce(1).write.parquet(f"{tmp_path}/conversations.parquet")
    con = duckdb.connect()
    con.execute(f"create view conversations as select * from '{tmp_path}/conversations.parquet/*.parquet'")
    got = rows(QUERIES["op8_chat"](spark, str(tmp_path)).toPandas())
    assert got == rows(con.execute(SQL["op8_chat"]).df())
