"""Workers serve one stage after the other, so what a task freed has to go back to the system when it ends."""

import subprocess
import sys

import pytest

from edge_credit.llm import codec
from edge_credit.llm.entry import vocabulary

TASK = """
import re
import pyarrow as pa
from edge_credit.llm import linedup, support

def held():
    return sum(map(int, re.findall(r"\\nPss_(?:Anon|Shmem):\\s+(\\d+)", open("/proc/self/smaps_rollup").read()))) // 1024

class Frame:
    def mapInArrow(self, work, shape):
        self.work = work

def batches():
    for b in range(3):
        lines = (f"line {i} of text {t} says word{i * t % 977} and " + "some more " * (i % 9) for t in range(2500) for i in range(60))
        text = list(lines)
        yield pa.RecordBatch.from_arrays([pa.array(["\\n".join(text[i : i + 60]) for i in range(0, len(text), 60)])], ["text"])

frame = Frame()
linedup.run_tiles(frame)
support.give_back()
before = held()
rows = sum(b.num_rows for b in frame.work(batches()))
assert rows > 100_000, rows
print(held() - before)
"""


@pytest.mark.skipif(not sys.platform.startswith("linux"), reason="reads /proc")
def test_a_task_gives_its_memory_back():
    out = subprocess.run([sys.executable, "-c", TASK], capture_output=True, text=True, check=True)
    assert int(out.stdout) < 60  # MB; without the release some 90 stay


def test_ids_do_not_depend_on_what_is_remembered():
    texts = [f"word{i % 37} other{i} and {'abc' * (i % 5)}, 12{i}!" for i in range(400)]
    small, large = codec.codec(vocabulary(), False, 64), codec.codec(vocabulary(), False)
    assert [small.encode(t) for t in texts] == [large.encode(t) for t in texts]
    assert len(small.spaced) <= 64 >= len(small.spaced.before)
