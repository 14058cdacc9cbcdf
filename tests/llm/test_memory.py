import subprocess
import sys

import pyarrow as pa

from cubemix.llm import common, substring_dedup


def test_freed_memory_is_given_back_once_the_rows_are_done(monkeypatch):
    calls = []
    monkeypatch.setattr(common, "give_back", lambda: calls.append(1))
    run = common.tidied(lambda batches: (b + 1 for b in batches))
    assert list(run(iter([1, 2]))) == [2, 3] and calls == [1]


def test_held_memory_is_not_mapped_anew():
    code = """
import resource, sys
import numpy as np
from cubemix.llm import common
common.hold_memory()
made = lambda: resource.getrusage(resource.RUSAGE_SELF).ru_minflt
a = np.ones(250_000, dtype=np.float32)
before = made()
for _ in range(200):
    b = a + a
    c = b * b
    del b, c
print(made() - before)
"""
    root = common.__file__.rsplit("/cubemix/", 1)[0]
    out = subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True, text=True, check=True, timeout=120)
    assert int(out.stdout) < 5000  # 200 pairs of arrays of 245 pages


def test_settled_functions_are_handed_bounded_batches(spark):
    sizes = lambda batches: (pa.RecordBatch.from_arrays([pa.array([b.num_rows])], names=["n"]) for b in batches)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    found = common.settle(spark.range(0, 5000, 1, 1).mapInArrow(sizes, "n long"), batch=substring_dedup.BATCH)
    assert sorted(r.n for r in found.collect()) == [1000, 2000, 2000]
    assert spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == before


def test_groups_of_texts_hold_few_characters():
    texts = pa.array(["word " * 20_000] * 12)
    held = [len(t.whole) for _, t in substring_dedup._groups(texts)]
    assert sum(held) == 1_200_000 and max(held) <= 350_000
