"""What the Python workers of the corpus operators hold: slices of batches, small chunks, no workers for small tables."""

import numpy as np
import pyarrow as pa

from clonegraph.llm import jaccard_join, kernels, runtime


def test_kernels_work_in_slices():
    """A batch is worked on in slices and chunks of bounded size; only a row that is longer is taken whole."""
    texts = pa.array([f"word{i} " * 400 for i in range(4000)])
    seen = []

    def run(batches):
        for b in batches:
            seen.append(b.nbytes)
            yield b

    out = pa.Table.from_batches(runtime.lean(run)(iter([pa.RecordBatch.from_arrays([texts], names=["text"])])))
    assert out.column(0).to_pylist() == texts.to_pylist()
    assert len(seen) > 2 and max(seen) < 5 << 20  # rows differ a little in length
    assert max(len(buf) for _, _, buf, _ in runtime.chunks(texts)) <= 1 << 18


def test_powers_of_long_texts_are_not_kept():
    long = "some words go on and on " * 100_000
    (_, whole), (_, short) = jaccard_join.sets(pa.array([long, long[:3000]]))
    assert np.array_equal(whole, short) and max(len(x) for x in kernels._powers.values()) <= kernels.KEPT


def test_small_tables_start_no_python_workers(spark):
    rows = [(1, None, 0.5, True), (2, "é", None, False)]
    df = runtime.small_table(spark, rows, "a int, b string, c double, d boolean")
    assert [tuple(r) for r in df.collect()] == rows and df.schema.simpleString() == "struct<a:int,b:string,c:double,d:boolean>"
    assert runtime.small_table(spark, [], "a int, b string").count() == 0
    assert "PythonRDD" not in df._jdf.queryExecution().toRdd().toDebugString()
