import pytest


@pytest.fixture
def docs(spark):
    """Documents from (doc_id, text) pairs, with the other columns and some whose names operators might use."""

    def make(rows):
        names = ("t", "n", "kind", "id", "_id", "_t", "h", "_h", "clash", "keep", "_keep", "digest", "fingerprint_", "salt", "_part", "rules", "row", "Id")
        full = [(i, t, "en", "src0", len(t or ""), *("x",) * len(names)) for i, t in rows]
        schema = "doc_id bigint, text string, lang string, source string, n_chars bigint, " + ", ".join(f"`{n}` string" for n in names if n != "Id")
        return spark.createDataFrame([r[:-1] for r in full], schema).repartition(3)

    return make
