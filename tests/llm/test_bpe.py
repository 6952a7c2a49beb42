import base64
import random

import numpy as np
from rawspatial import _tokenizer_assets as P
import tiktoken

from rawspatial.llm import bpe


def reference():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(bpe.default_ranks(), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_perfect_hash_is_minimal():
    keys = [str(i).encode() for i in range(999)]
    built = bpe.PerfectHash(keys)
    assert sorted(built.slots) == list(range(999))
    assert all(keys[built.find(k)] == k for k in keys)


def test_equal_to_reference_and_round_trip():
    own, other = bpe.codec(bpe.default_ranks()), reference()
    random.seed(7)
    pool = "".join(map(chr, [*range(1, 0x500), *range(0x1F600, 0x1F640), *range(0x4E00, 0x4E40)])) + "  \n\t's"
    texts = ["", " ", "\x1c\x85 x", "a" * 3000, "<|endoftext|>", " \n\n  word's"]
    texts += ["".join(random.choices(pool, k=random.randint(1, 80))) for _ in range(400)]
    for t in texts:
        packed = own.encode(t)
        assert np.frombuffer(packed, "<u4").tolist() == other.encode_ordinary(t)
        assert own.decode(packed) == t.encode()


def test_frames(spark):
    rows = [(1, "héllo wörld", "x"), (2, None, "y"), (3, "", None), (3, "", None), (None, "a b", "z")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, ids string")
    coded = bpe.encode(docs)
    back = {(r.doc_id, bytes(r.data)) for r in bpe.decode(coded).collect()}
    assert back == {(i, (t or "").encode()) for i, t, _ in rows}
    found = {r.doc_id: r.n_tokens for r in bpe.digests(docs).collect()}
    assert found[2] == found[3] == 0 and found[1] > 0
    assert bpe.digests(docs.limit(0)).count() == 0
