import pytest


@pytest.fixture(scope="session")
def docs_of(spark):
    def make(rows, schema="doc_id long, text string, lang string, source string, n_chars long"):
        return spark.createDataFrame([tuple(r) + (None,) * (5 - len(r)) if schema.startswith("doc_id long, text string, lang") else r for r in rows], schema)

    return make
