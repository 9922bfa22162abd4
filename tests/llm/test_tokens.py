import zlib
from functools import lru_cache

import numpy as np
from tokenizers import Tokenizer

from chunkgraph.llm import packing, tokens
from chunkgraph.llm._tokenizer import PieceEncoder, default_tokenizer, encoder
from chunkgraph.storage import scratch

from .helpers import AWKWARD, clashing, docs

TEXTS = [*AWKWARD, "a  b", " lead", "trail ", "a\n b", "a \nb", "x<|endoftext|>y", "tab\t t", "a. B, c; 12 345 +1 (200) ñandú don't", "nb  sp 　 x"]


@lru_cache(maxsize=1)
def library():
    return Tokenizer.from_file(default_tokenizer())


def ids_of(text):
    return library().encode(text or "", add_special_tokens=False).ids


def test_pieces_equal_the_library():
    e = encoder(default_tokenizer())
    got = e.encode([t or "" for t in TEXTS])
    assert [np.frombuffer(g, e.dtype).tolist() for g in got] == [ids_of(t) for t in TEXTS]


PARTS = ["two", "here", "a", "ñandú", "don't", "x.", "12", "3.5", "...", "<|endoftext|>", "<|end", "Straße", "中文", "😀", "'s", "--", "\x1c", "\u180e", "\u200b", "it!"]
GAPS = [" "] * 12 + ["\n"] * 4 + ["  ", " \n", "\n ", "\n\n", "\t", "\u00a0", "\u3000", "\r\n", "\x85", "", ""]


def test_random_texts_with_a_warm_cache():
    """Whatever texts a worker saw before, and in whatever batches: a space, a newline and a word are not a newline and a word."""
    random = __import__("random").Random(5)
    e = PieceEncoder(default_tokenizer())
    e.CHUNK = 4000
    list(e.encode(["see one\ntwo here"]))
    assert list(e.encode(["ends with space \ntwo here"])) == e.whole(["ends with space \ntwo here"])
    for size in (1, 3, 700, 1300):
        texts = ["".join(random.choice(PARTS) + random.choice(GAPS) for _ in range(random.choice([0, 1, 3, 9]))) for _ in range(size)]
        texts = [random.choice(GAPS) + t if random.random() < 0.3 else t for t in texts]
        assert list(e.encode(texts)) == e.whole(texts)


def test_ids_do_not_depend_on_what_a_worker_saw(spark):
    texts = ["see one\ntwo here", "ends with space \ntwo here", "tail \n", "see one two here"] * 40
    got = {r.doc_id: r.ids_crc32 for r in tokens.tokens_round_trip(docs(spark, texts)).collect()}
    assert got == {i: zlib.crc32(np.array([*ids_of(t), 2], "<u4")) for i, t in enumerate(texts)}
    check_packing(packing.pack_documents(docs(spark, texts), size=64).collect(), texts, 64)


def test_round_trip(spark):
    ids = [17 * i % 101 for i in range(len(TEXTS))]
    df = clashing(docs(spark, TEXTS, ids))
    got = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in tokens.tokens_round_trip(df.repartition(3), length=16).collect()}
    want, start = {}, 0
    for i, t in sorted(zip(ids, TEXTS, strict=True)):
        x = np.array([*ids_of(t), 2], "<u4")
        want[i] = (start, len(x), zlib.crc32(x))
        start += len(x)
    assert got == want


def test_random_access_and_masks(spark):
    root = scratch(spark, "tokens-test")
    manifest = tokens.write_tokens(docs(spark, TEXTS), root, length=8).collect()
    stream = np.concatenate([[*ids_of(t), 2] for t in TEXTS])
    seen = 0
    for m in sorted(manifest, key=lambda m: m.shard):
        shard = tokens.Shard(f"{root}/{m.file}")
        part = stream[m["first"] : m["first"] + m.n_tokens]
        for k in (0, m.n_sequences // 2, m.n_sequences - 1):
            ids, mask = shard.sequence(k)
            opened = mask.buffers()[1]
            assert not ids.flags.owndata and opened.address == shard.file.get_batch(k // tokens.BATCH_ROWS).column("mask").flatten().buffers()[1].address
            mask = np.array(mask.to_pylist())
            assert len(ids) == 8 and ids[mask].tolist() == part[k * 8 : (k + 1) * 8].tolist()
        seen += m.n_tokens
    assert seen == len(stream)


def test_empty(spark):
    assert tokens.tokens_round_trip(docs(spark, [])).count() == 0
    assert packing.pack_documents(docs(spark, [])).count() == 0


def check_packing(rows, texts, size):
    pieces, sequences = {}, {}
    for r in rows:
        pieces.setdefault(r.doc_id, []).append(r)
        sequences.setdefault(r.sequence_id, []).append(r)
    for i, t in enumerate(texts):
        x, at = np.array([*ids_of(t), 1], "<u4"), 0
        for r in sorted(pieces[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(x) and r.ids_crc32 == zlib.crc32(x[at : at + r.length])
            at += r.length
        assert at == len(x)
    for of in sequences.values():
        at = 0
        for r in sorted(of, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at == size or at < size and at & (at - 1) == 0


def test_packing(spark):
    check_packing(packing.pack_documents(clashing(docs(spark, TEXTS)).repartition(2), size=64, group_tokens=500).collect(), TEXTS, 64)


def test_packing_balances_cost():
    lengths = [int(x) for x in np.random.default_rng(0).integers(1, 2047, 400)]
    cost = {}
    for _, _, n, to, _ in packing.pack(lengths, 2048):
        cost[to] = cost.get(to, 0) + n + n * n / 2048
    full = sorted(cost.values())[11:]
    assert max(full) < 2.1 * min(full)
