"""Token ids by the tokenizers library, with a bounded cache of encoded pieces."""

from __future__ import annotations

import json
import os
import re
from collections.abc import Iterator
from functools import lru_cache

from chunkgraph.llm._common import CACHES, claim

STOPS = ".,;:!?"
# Fixed signs of byte-level BPE: bytes that print stand for themselves, the others in order for 256 and up.
_PRINTED = {*range(33, 127), *range(161, 173), *range(174, 256)}
BYTE_SIGNS = dict(zip([b for b in range(256) if b not in _PRINTED], range(256, 512), strict=False))
SPACE_SIGN = chr(BYTE_SIGNS[32])
#: Before a space or a newline that a visible character follows.
CUT = re.compile(r"(?=[ \n]\S)")


class PieceEncoder:
    """Encodes whole texts; equal to ``Tokenizer.encode(text, add_special_tokens=False)``.

    Byte-level BPE with its usual split pattern never merges across the place before a single white space that a visible
    character follows, whatever stands before it. So a text is cut there and each distinct piece is encoded once. Where
    white space is a single space or newline between visible characters, pieces are found by Arrow: a piece that begins
    with a newline is that newline and a word, any other is a space and a word, so no two kinds share a key. A text in
    which white space runs together, or stands at its end, is cut by the rule itself; one that holds the text of an
    added token is encoded as one. Other kinds of tokenizer always encode the text as one.
    """

    #: Encoded pieces that a worker keeps of each kind, those that a chunk holds more than once; a full cache stays as it is.
    KEEP = 60_000
    #: Bytes that are cut into pieces at once.
    CHUNK = 1 << 22

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks are the parallel parts
        self.tokenizer = Tokenizer.from_file(path)
        form = json.loads(self.tokenizer.to_str())
        split = form.get("pre_tokenizer") or {}
        self.by_piece = form["model"]["type"] == "BPE" and split.get("type") == "ByteLevel" and split.get("use_regex", True) and not split.get("add_prefix_space") and not form.get("normalizer")
        self.added = [x["content"] for x in form.get("added_tokens", [])]
        self.dtype = "<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4"
        self.mark = self.tokenizer.encode("\n", add_special_tokens=False).ids
        self.by_piece = self.by_piece and len(self.mark) == 1
        self.kept: dict[str, bytes] = {}
        self.cut: dict[str, bytes] = {}
        self.newline, *stops = self.whole(["\n", *STOPS])
        self.stops = dict(zip(STOPS, stops, strict=True))

    def whole(self, texts: list[str]) -> list[bytes]:
        import numpy as np

        return [np.array(x.ids, self.dtype).tobytes() for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _fresh(self, pieces: list[str]) -> dict[str, bytes]:
        """Ids of pieces, each a newline and a word or a word that a space precedes.

        Letters with or without one stop are merged by the model itself, as nothing else splits them; other words go
        many at once on lines of their own, told apart by the id of the newline, which stays alone before them.
        """
        from array import array

        import numpy as np

        out, width, rest, known = {}, np.dtype(self.dtype).itemsize, [], self.kept.get
        tokenize, kind, stops = self.tokenizer.model.tokenize, "H" if width == 2 else "I", self.stops
        for p in pieces:
            stop = stops.get(p[-1])
            stem = p[:-1] if stop else p
            bare = p[0] == "\n"
            word = stem[1:] if bare else stem
            if not word.isalpha():
                rest.append(p)
                continue
            ids = known(stem) or out.get(stem)
            if ids is None:
                shown = word if word.isascii() else word.encode().decode("latin-1").translate(BYTE_SIGNS)
                ids = array(kind, [t.id for t in tokenize(shown if bare else SPACE_SIGN + shown)]).tobytes()
                if bare:
                    ids = self.newline + ids
                out[stem] = ids
            if stop:
                out[p] = ids + stop
        for k in range(0, len(rest), 2000):
            part = rest[k : k + 2000]
            lines = "".join(p if p[0] == "\n" else "\n " + p for p in part)
            ids = np.array(self.tokenizer.encode_batch_fast([lines], add_special_tokens=False)[0].ids, self.dtype)
            at = np.flatnonzero(ids == self.mark[0])
            if len(at) != len(part):
                out.update(zip(part, self.whole([p if p[0] == "\n" else " " + p for p in part]), strict=True))
                continue
            data, starts = ids.tobytes(), (at * width).tolist()
            for p, x, y in zip(part, starts, [*starts[1:], len(data)], strict=True):
                out[p] = data[x if p[0] == "\n" else x + width : y]
        return out

    def encode(self, texts) -> Iterator[bytes]:
        """Ids of each text (of a list, or an Arrow column) as little-endian integers of ``dtype``; null gives none."""
        import pyarrow as pa
        import pyarrow.compute as pc

        column = pc.fill_null(pa.array(texts, pa.string()) if isinstance(texts, list) else texts, "")
        first, held = 0, 0
        for k, n in enumerate(pc.binary_length(column).to_pylist(), 1):
            held += n
            if held >= self.CHUNK or k == len(column):
                part = column.slice(first, k - first)
                yield from self._encode(part) if self.by_piece else self.whole(part.to_pylist())
                first, held = k, 0

    def _encode(self, column) -> list[bytes]:
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        lists = pc.split_pattern(pc.replace_substring(column, "\n", " \n"), " ")
        bounds = lists.offsets.to_numpy().astype(np.int64)
        coded = lists.values.dictionary_encode()
        pieces, index = coded.dictionary.to_pylist(), coded.indices.to_numpy()
        heads = bounds[:-1] - bounds[0]
        known = self.kept.get
        found = list(map(known, pieces))
        missed = [i for i, ids in enumerate(found) if ids is None]
        # an empty piece, or one with more white space at its ends, means that white space runs together; none is kept
        odd = [i for i in missed if not (w := p[1:] if (p := pieces[i])[:1] == "\n" else p) or w[0].isspace() or w[-1].isspace()]
        direct = np.zeros(len(column), bool)
        if odd:
            at = np.zeros(len(pieces), bool)
            at[odd] = True
            at = at[index]
            at[heads] = False
            direct = np.add.reduceat(at, heads) > 0
            for i in odd:
                found[i] = b""
        for a in self.added:
            direct |= pc.match_substring(column, a).to_numpy(zero_copy_only=False)
        fresh = self._fresh([pieces[i] for i in missed if found[i] is None])
        for i in missed:
            if found[i] is None:
                found[i] = fresh[pieces[i]]
        if missed and len(self.kept) < self.KEEP:
            often = np.bincount(index, minlength=len(pieces)) > 1
            self.kept.update((p, ids) for i in missed if often[i] and (ids := fresh.get(p := pieces[i])) is not None)
        index = index.astype(np.int64)
        index[heads] = len(found) + np.arange(len(heads))
        found += self.whole(lists.values.take(pa.array(heads + bounds[0])).to_pylist())
        joined = pa.array(found, pa.binary()).take(pa.array(index))
        ends = np.frombuffer(joined.buffers()[1], np.int32)[joined.offset : joined.offset + len(joined) + 1]
        data, cut = memoryview(joined.buffers()[2] or b""), ends[bounds - bounds[0]].tolist()
        rule = set(np.flatnonzero(direct).tolist())
        return [self._by_rule(column[k].as_py()) if k in rule else bytes(data[x:y]) for k, (x, y) in enumerate(zip(cut, cut[1:], strict=False))]

    def _by_rule(self, text: str) -> bytes:
        if any(a in text for a in self.added):
            return self.whole([text])[0]
        out, part = [], []
        # a bounded number of pieces at a time
        starts = [0]
        for m in CUT.finditer(text):
            if m.start() - starts[-1] >= self.CHUNK:
                starts.append(m.start())
        for a, b in zip(starts, [*starts[1:], len(text)], strict=True):
            part = [p for p in CUT.split(text[a:b]) if p]
            fresh = list({p for p in part if p not in self.cut})
            fresh = dict(zip(fresh, self.whole(fresh), strict=True))
            if len(self.cut) + len(fresh) <= self.KEEP:
                self.cut.update(fresh)
            out += [fresh.get(p) or self.cut[p] for p in part]
        return b"".join(out)


@lru_cache(maxsize=1)
def encoder(path: str) -> PieceEncoder:
    """One per worker process and file."""
    claim("encoder")
    return PieceEncoder(path)


CACHES["encoder"] = encoder.cache_clear


def default_tokenizer() -> str:
    from chunkgraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")
