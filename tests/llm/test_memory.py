"""What the text operators' Python tasks hold at a time, and what they leave behind."""

from __future__ import annotations

import subprocess
import sys
import tracemalloc
from collections import Counter
from pathlib import Path

import numpy as np
import pyarrow as pa

from tallykeep.llm import token_records, toxicity
from tallykeep.llm.queries import tokenizer_file

ARROW_TASKS = """
import re
import pyarrow as pa
from tallykeep.llm import common

def held():
    return int(re.search(r"\\nPss_Anon:\\s+(\\d+)", open("/proc/self/smaps_rollup").read())[1]) / 1024

def received(mb):
    for k in range(8):
        sink = pa.BufferOutputStream()
        batch = pa.RecordBatch.from_arrays([pa.array([b"x" * 1000] * (mb * 1000 + k), pa.binary())], ["text"])
        with pa.ipc.new_stream(sink, batch.schema) as w:
            w.write_batch(batch)
        del batch
        yield pa.ipc.open_stream(sink.getvalue()).read_next_batch()

def run(batches):
    for batch in batches:
        yield batch.slice(0, 1).to_pylist()

list(common.tidy(run)(received(1)))
before = held()
list(common.tidy(run)(received(20)))
print(held() - before)
"""


def test_tasks_give_arrows_memory_back():
    done = subprocess.run([sys.executable, "-c", ARROW_TASKS], cwd=Path(__file__).resolve().parents[2], capture_output=True, text=True, timeout=120)
    assert float(done.stdout.split()[-1]) < 10, done.stderr


def test_token_records_get_small_batches(spark, tmp_path, monkeypatch):
    def told(config, end_id):
        return lambda batches: (pa.RecordBatch.from_arrays([pa.array([b"%d %d" % (b.nbytes, b.num_rows)])], ["value"]) for b in batches)

    monkeypatch.setattr(token_records, "framing", told)
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    docs = spark.range(100).selectExpr("id AS doc_id", "repeat('word ', 60000) AS text")
    token_records.write_records(docs, f"{tmp_path}/out", tokenizer_file(), partitions=1)
    sizes = [tuple(map(int, r.value.split())) for r in spark.read.text(f"{tmp_path}/out").collect()]
    assert sum(n for _, n in sizes) == 100 and max(b for b, _ in sizes) < 6e6
    assert spark.conf.get(key, None) is None
    spark.conf.set(key, "1000000")  # the session's own limit holds
    try:
        token_records.write_records(docs, f"{tmp_path}/own", tokenizer_file(), partitions=1)
        assert spark.conf.get(key) == "1000000"
    finally:
        spark.conf.unset(key)
    assert max(int(r.value.split()[0]) for r in spark.read.text(f"{tmp_path}/own").collect()) < 2e6


def test_places_are_dense():
    places, hashes = token_records.Places(), np.random.default_rng(1).permutation(np.arange(1, 1_200_001, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    for part in np.array_split(hashes, 12):
        places.add(part)
    assert (places.find(hashes) == np.arange(len(hashes))).all() and (places.find(hashes + np.uint64(1)) == -1).all()
    assert 2 * len(places) <= len(places.keys) <= 4 * len(places)


def test_telling_words_in_little_memory():
    draw = np.random.default_rng(2)
    texts, others = ([b" ".join(b"%s%d" % (x, i) for i in draw.integers(0, 20_000, 300)) for _ in range(800)] for x in (b"a", b"b"))
    texts = [t + b" odd Word end" for t in texts] + [b"", b"odd"]
    others = [t + b" word" for t in others]

    def seen(rows):
        pairs = {p for t in rows for p in zip([b"", *t.lower().split()], t.lower().split())}
        return Counter(w for _, w in pairs), len(pairs) + 1

    (own, n), (rest, m) = seen(texts), seen(others)
    ratio = lambda w, c, here: 2 * (c * np.log(c / here) + (rest[w] * np.log(rest[w] / (c + rest[w] - here)) if rest[w] else 0.0))
    wanted = {w: ratio(w, c, (c + rest[w]) * n / (n + m)) for w, c in own.items() if c >= toxicity.LEAST_SEEN and c / n >= toxicity.LEAST_LIFT * (rest[w] + 1) / m}
    wanted = {w: r for w, r in wanted.items() if r >= toxicity.LEAST_RATIO}
    tracemalloc.start()
    found = toxicity.telling(texts, others)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert found == wanted and len(found) > 100
    assert peak < 25e6, peak
