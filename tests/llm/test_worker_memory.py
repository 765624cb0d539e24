"""What Python workers take: bounded work arrays during a task, and little once it has ended."""

import random
import subprocess
import sys
import tracemalloc
from pathlib import Path

import pyarrow as pa
import pytest

from depkeeper.llm.byte_bpe import ENCODED_BYTES, Encoder, _texts
from depkeeper.llm.common import text_chunks
from depkeeper.llm.quality_rules import RepetitionLimits, keep_good
from depkeeper.llm.registry import multi_vocabulary


class Docs:
    """Stands for a table; gives the function that its workers would run."""

    columns, schema = ["doc_id", "text"], None

    @staticmethod
    def mapInArrow(run, schema):
        return run


def texts(seed: int, rows: int = 2000, words: int = 300) -> pa.RecordBatch:
    r = random.Random(seed)
    made = [" ".join(f"{x:x}" for x in r.choices(range(1 << 28), k=words)) for _ in range(rows)]
    return pa.RecordBatch.from_pydict({"doc_id": pa.array(range(rows)), "text": pa.array(made)})


def peak_mb(work) -> float:
    tracemalloc.start()
    try:
        work()
        return tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()


def test_quality_rules_judge_little_at_a_time():
    batch = texts(1)
    assert batch.nbytes > 4e6
    kept = []
    assert peak_mb(lambda: kept.extend(keep_good(Docs(), RepetitionLimits())(iter([batch])))) < 80
    assert pa.Table.from_batches(kept).equals(pa.Table.from_batches([batch]))


def test_encoders_remember_a_bounded_number_of_words():
    encoder, batch = Encoder(multi_vocabulary()), texts(2)

    def work():
        for _, _, data, offsets in text_chunks(batch["text"], ENCODED_BYTES):
            encoder.encode(_texts(data, offsets))

    assert peak_mb(work) < 90


LEFT = """
import re, sys
from pathlib import Path
sys.path[:0] = sys.argv[1:]
import test_worker_memory as t
anon = lambda: sum(map(int, re.findall(r"\\nPss_Anon:\\s+(\\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1024
run = t.keep_good(t.Docs())
list(run(iter([t.texts(1, 20)])))
before = anon()
for _ in run(map(t.texts, range(3))):
    pass
print(anon() - before)
"""


@pytest.mark.skipif(not Path("/proc/self/smaps_rollup").exists(), reason="memory can't be read here")
def test_a_worker_gives_back_what_its_task_took():
    here = Path(__file__).resolve().parent
    done = subprocess.run([sys.executable, "-c", LEFT, str(here), str(here.parent.parent)], capture_output=True, text=True, check=True)
    assert float(done.stdout) < 20
