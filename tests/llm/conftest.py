import pytest


@pytest.fixture()
def docs_of(spark):
    def make(rows, extra: bool = False):
        schema = "doc_id long, text string, lang string, source string, n_chars long"
        df = spark.createDataFrame([(i, t, lang, s, None if t is None else len(t)) for i, t, lang, s in rows], schema)
        if extra:
            # columns whose names the operators use inside
            for c in ("score", "_found", "_pieces", "bucket", "component_id", "_hit", "root", "h1", "regs", "digest", "whole", "last"):
                df = df.withColumn(c, df.doc_id)
        return df

    return make
