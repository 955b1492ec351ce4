"""Token ids of texts by the tokenizers library, chunk by chunk.

ASCII white space parts chunks in every text, and the tokenizer's own splitting never joins what it parts, so a text's
ids are those of its chunks in a row. Chunks repeat, so most are looked up; new ones are encoded in batches. What is
remembered is bounded. The vocabulary file's path is a parameter; it must be readable on the executors.
"""

from __future__ import annotations

import gc
import json
import os

import numpy as np

from .common import give_back

_shared: dict[str, "Encoder"] = {}
#: Words that are looked up together, and bytes of texts that are parted together.
TOGETHER = 500_000
BYTES = 3_000_000
#: Closing marks, and the first character beyond those whose lower case every library agrees on.
MARKS, PLAIN = b".,;:!?#%*&", "\u0130"


class Encoder:
    def __init__(self, path: str, end: int = 1, most: int = 1_000_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.size = self.tokenizer.get_vocab_size(with_added_tokens=True)
        self.kind = np.dtype("<u2" if self.size <= 65_536 else "<u4")
        self.end = np.array([end], self.kind).tobytes()
        self.known: dict[bytes, bytes] = {}
        # word beginnings must not matter, case neither: told by trying
        probe = [e.ids for e in self.tokenizer.encode_batch(["word", "Éword.,", "éword", ".,", "WORD!"], add_special_tokens=False)]
        self.folds = probe[1] == probe[2] + probe[3] and probe[4][:-1] == probe[0]
        for tail in [*MARKS.decode(), ".%%%", ",***", "!?", "###", "&&&.", ":;"]:
            one, two = (e.ids for e in self.tokenizer.encode_batch([f"éword{tail}", tail], add_special_tokens=False))
            self.folds = self.folds and one == probe[2] + two
        special = [(i, t.content) for i, t in self.tokenizer.get_added_tokens_decoder().items() if t.special and t.content.startswith("<|")]
        self.mark_id, mark = special[0] if special else (None, None)
        self.mark = mark.encode() if mark else None
        self.most = most
        # whether an id ends a word, where the vocabulary marks that
        suffix = (json.loads(self.tokenizer.to_str())["model"] or {}).get("end_of_word_suffix")
        self.ends = None
        if suffix:
            self.ends = np.zeros(self.size, bool)
            self.ends[[i for w, i in self.tokenizer.get_vocab(with_added_tokens=False).items() if w.endswith(suffix)]] = True

    @classmethod
    def shared(cls, path: str, end: int = 1) -> "Encoder":
        """One for each Python worker, so that what it remembers serves all its tasks."""
        name = f"{path}:{end}"
        if name not in _shared:
            _shared[name] = cls(path, end)
        return _shared[name]

    @staticmethod
    def forget() -> None:
        """Lets go of the worker's encoders; tasks that come after the last text has been encoded call it."""
        if _shared:
            _shared.clear()
            give_back()

    def learn(self, chunks: set[bytes]) -> None:
        """Encodes chunks many at a time.

        A chunk of plain Latin letters and closing marks is put together from its word in lower case and its marks,
        which this kind of tokenizer always parts; words come in several such forms. Both are single words to the
        tokenizer, so where its ids tell where words end, a space between them is enough. Between other chunks stands a
        special token, which parts texts before all else.
        """
        single, whole, made, known = set(), set(), [], self.known
        one, folds, marks, plain = single.add, self.folds, MARKS, PLAIN
        for w in chunks:
            if folds and w.isalpha():  # ASCII letters only
                low = w.lower()
                if low == w:
                    one(w)
                    continue
                tail = b""
            elif folds and (stem := w.rstrip(marks)) and (letters := stem.decode("utf-8")).isalpha() and max(letters) < plain:
                low, tail = letters.lower().encode(), w[len(stem) :]
                if low == w:
                    one(w)
                    continue
            else:
                whole.add(w)
                continue
            made.append((w, low, tail))
        for _, low, tail in made:
            if low not in known:
                one(low)
            if tail and tail not in known:
                one(tail)
        if self.ends is None:
            whole |= single
        else:
            part = list(single)
            for at in range(0, len(part), 4096):
                some = part[at : at + 4096]
                ids = np.array(self.ids([b" ".join(some).decode("utf-8")])[0], np.int64)
                stop = np.flatnonzero(self.ends[ids]) + 1
                if len(stop) != len(some):
                    whole.update(some)
                    continue
                self._cut(some, ids, np.concatenate([[0], stop[:-1]]), stop)
        new, odd = [], []
        for w in whole:
            (odd if self.mark is None or b"<|" in w else new).append(w)
        for at in range(0, len(new), 4096):
            some = new[at : at + 4096]
            ids = np.array(self.ids([self.mark.join(some).decode("utf-8")])[0], np.int64)
            edge = np.flatnonzero(ids == self.mark_id)
            if len(edge) + 1 != len(some):
                odd += some
                continue
            self._cut(some, ids, np.concatenate([[0], edge + 1]), np.append(edge, len(ids)))
        for at in range(0, len(odd), 4096):
            some = odd[at : at + 4096]
            for w, e in zip(some, self.ids([x.decode("utf-8") for x in some]), strict=True):
                known[w] = np.array(e, self.kind).tobytes()
        for w, low, tail in made:
            known[w] = known[low] + known[tail] if tail else known[low]

    def _cut(self, words: list[bytes], ids: np.ndarray, begin: np.ndarray, stop: np.ndarray) -> None:
        data, size = ids.astype(self.kind).tobytes(), self.kind.itemsize
        self.known.update(zip(words, [data[a:b] for a, b in zip((begin * size).tolist(), (stop * size).tolist(), strict=True)], strict=True))

    def ids(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def encode(self, text: bytes) -> np.ndarray:
        """Ids of a text and the end id."""
        return self.encode_many([text])[0]

    def encode_many(self, texts: list[bytes]) -> list[np.ndarray]:
        """Ids of each text and its end id. Texts are parted and their words numbered by Arrow; only the distinct ones of
        half a million words are looked up, and what is new among them is learnt at once. A very long text is cut
        into as many words, so that its chunks fit what is remembered."""
        out: list[np.ndarray] = []
        group, size = [], 0
        # nothing here refers to itself, so looking for cycles among millions of words would be in vain
        collecting = gc.isenabled()
        gc.disable()
        try:
            for t in texts:
                group.append(t)
                size += len(t)
                if size >= BYTES:
                    out += self._texts(group)
                    group, size = [], 0
            return out + self._texts(group)
        finally:
            if collecting:
                gc.enable()

    def _texts(self, group: list[bytes]) -> list[np.ndarray]:
        import pyarrow as pa
        import pyarrow.compute as pc

        if not group:
            return []
        starts = np.concatenate([[0], np.cumsum([len(t) for t in group])])
        joined = pa.LargeStringArray.from_buffers(len(group), pa.py_buffer(starts), pa.py_buffer(b"".join(group)))
        parts = pc.ascii_split_whitespace(joined)
        offsets, words = parts.offsets.to_numpy(), parts.values.view(pa.large_binary())
        # white space at a text's ends leaves an empty word there
        real = pc.greater(pc.binary_length(words), 0)
        edge = np.concatenate([[0], np.cumsum(real.to_numpy(zero_copy_only=False))])[offsets]
        words = words.filter(real)
        pieces, counts = [], []
        for at in range(0, len(words), TOGETHER):
            one = words.slice(at, TOGETHER).dictionary_encode()
            found, codes = self._known(one.dictionary.to_numpy(zero_copy_only=False).tolist()), one.indices.to_numpy()
            sizes = np.fromiter(map(len, found), np.int64, len(found)) // self.kind.itemsize
            n = sizes[codes]
            skip = (np.cumsum(sizes) - sizes)[codes] - (np.cumsum(n) - n)
            pieces.append(np.frombuffer(b"".join(found), self.kind)[np.arange(n.sum()) + np.repeat(skip, n)])
            counts.append(n)
        ids = np.concatenate(pieces) if pieces else np.zeros(0, self.kind)
        stop = np.concatenate([[0], np.cumsum(np.concatenate(counts))] if counts else [[0]])[edge]
        end = np.frombuffer(self.end, self.kind)
        return [np.concatenate([ids[a:b], end]) for a, b in zip(stop[:-1].tolist(), stop[1:].tolist(), strict=True)]

    def _known(self, distinct: list[bytes]) -> list[bytes]:
        """Ids of distinct words; those not remembered are learnt."""
        known = self.known
        found = list(map(known.get, distinct))
        new = [i for i, x in enumerate(found) if x is None]
        if new:
            if len(known) + len(new) > self.most:
                known.clear()
            self.learn({distinct[i] for i in new})
            for i in new:
                found[i] = known[distinct[i]]
        return found


def word_bpe() -> str:
    """Where this box keeps the public vocabulary that the queries use."""
    from pathsieve import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")
