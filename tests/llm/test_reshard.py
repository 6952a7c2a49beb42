import itertools
import random
import zlib
from collections import Counter

import numpy as np

from rawspatial.llm import reshard


def test_flow_is_least():
    random.seed(2)
    for _ in range(30):
        supply = [random.randint(0, 4) for _ in range(3)]
        target = reshard.capacities(sum(supply), 3)
        moved = reshard.flow(supply, target)
        assert moved.sum(axis=1).tolist() == supply and moved.sum(axis=0).tolist() == target
        stays = sum(min(a, b) for a, b in zip(supply, target))
        assert np.trace(moved) == stays


def test_assign(spark):
    random.seed(1)
    rows = [(i, None if i % 97 == 0 else "é" * random.randint(0, 300), "hot" if i % 3 else f"s{i % 11}") for i in range(900)]
    rows += [(5, "same", None), (5, "same", None), (None, "x", "y")]
    frame = spark.createDataFrame([(*r, 1) for r in rows], "doc_id bigint, text string, source string, shard int")
    got = reshard.assign(frame).collect()
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in got) == Counter((i, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for i, t, _ in rows)
    slots = {}
    for r in got:
        slots.setdefault(r.shard, []).append(r.slot)
    assert set(slots) == set(range(24)) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    sizes = Counter()
    for r in got:
        sizes[r.shard] += r.size
    assert max(sizes.values()) - min(sizes.values()) <= 1000
    assert reshard.assign(frame.limit(0)).count() == 0


def test_rewrite_leaves_untouched_shards(spark, tmp_path):
    frame = spark.createDataFrame([(i, "x" * 10, f"s{i % 5}", 0) for i in range(400)], "doc_id bigint, text string, source string, Shard int")
    out = str(tmp_path / "shards")
    counts = {r.shard: r for r in reshard.rewrite(frame, out).collect()}
    back = spark.read.parquet(out)
    assert back.count() == sum(r.n_rows for r in counts.values() if r.rewritten)
    assert all(r.rewritten for r in counts.values() if r.n_moved)
    assert list(itertools.chain(back.columns))[-1] == "shard"
