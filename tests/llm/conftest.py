import pytest


@pytest.fixture()
def docs(spark):
    """Make a documents table of (doc_id, text) rows, with the other columns of the real one."""

    def make(rows, folder=None):
        schema = "doc_id bigint, text string, lang string, source string, n_chars bigint"
        df = spark.createDataFrame([(i, t, "en", "s", len(t) if t is not None else None) for i, t in rows], schema)
        if folder is None:
            return df
        df.repartition(3).write.parquet(str(folder))
        return spark.read.parquet(str(folder))

    return make
