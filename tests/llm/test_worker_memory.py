"""A Python worker serves the tasks of all operators in turn: it keeps nothing of the last one."""

import subprocess
import sys
from types import SimpleNamespace

import pyarrow as pa

from pathsieve.llm import packing, tokens

GIVES_BACK = """
import random, re
import pyarrow as pa
from pathsieve.llm import common, tokens

def held():
    return sum(map(int, re.findall(r"\\nPss_Anon:\\s+(\\d+)", open("/proc/self/smaps_rollup").read()))) / 1024

def run(batches):
    encoder, rnd = tokens.Encoder(tokens.word_bpe()), random.Random(1)
    for _ in batches:
        encoder.encode_many([b" ".join(b"%x" % rnd.getrandbits(32) for _ in range(3_000)) for _ in range(50)])
        yield 1

assert list(run([1, 2])) == [1, 1]
before = held()
assert list(common.tidy(run)([1, 2])) == [1, 1]
print(before - held())
"""


def test_a_task_gives_memory_back():
    """The pipeline ended above an executor's memory: workers kept what earlier stages had freed."""
    assert float(subprocess.run([sys.executable, "-c", GIVES_BACK], capture_output=True, text=True, check=True, timeout=120, cwd=packing.__file__.rpartition("/pathsieve/")[0]).stdout) > 20


def test_laying_forgets_the_words(spark, monkeypatch):
    """What was encoded is laid into sequences by the same workers, which then need no vocabulary."""
    run = []
    monkeypatch.setattr(packing, "tidy", lambda f: run.append(f) or f)
    packing.pack(spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string"), tokens.word_bpe())
    encode, first = run
    monkeypatch.setattr("pyspark.TaskContext.get", lambda: SimpleNamespace(partitionId=lambda: 0))
    (b,) = encode(iter([pa.RecordBatch.from_arrays([pa.array([1, 2]), pa.array(["a b", None])], ["doc_id", "text"])]))
    assert tokens._shared
    (laid,) = first(iter([b]))
    assert not tokens._shared and laid.column("k").to_pylist() == [1, 2] and laid.column("length").to_pylist()[1] == 1
