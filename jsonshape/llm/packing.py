"""Order-preserving packing of documents into fixed windows by dynamic programming.

Documents of an input partition form one stream of token ids. A cut may stand at a document end, after a sentence
end, or (for sentences longer than `hard_step`) inside a sentence. The programme minimises padding plus cut penalties:

    best[j] = min over i with pos[j] - pos[i] <= window of  best[i] + (window - (pos[j] - pos[i])) + penalty[j]

best[i] + pos[i] alone depends on i, so the minimum over the sliding range comes from a monotone queue in O(1).
No shuffle: a partition is packed where it is read, block by block, with the last open window carried over.
"""

from __future__ import annotations

import re
import zlib
from collections import deque
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jsonshape.llm.common import kept, lean

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
DOC_CUT, SENTENCE_CUT, HARD_CUT = 0.0, 8.0, 32.0


def best_cuts(pos: np.ndarray, penalty: np.ndarray, window: int) -> list[int]:
    """Indices into `pos` of the cheapest cuts; pos[0] = 0, gaps are at most `window`. The last is always cut."""
    n = len(pos)
    p, pen = pos.tolist(), penalty.tolist()
    best, back = [0.0] * n, [0] * n
    queue: deque[int] = deque([0])
    for j in range(1, n):
        while p[j] - p[queue[0]] > window:
            queue.popleft()
        i = queue[0]
        best[j] = best[i] + window - (p[j] - p[i]) + pen[j]
        back[j] = i
        value = best[j] + p[j]
        while queue and best[queue[-1]] + p[queue[-1]] >= value:
            queue.pop()
        queue.append(j)
    cuts = [n - 1]
    while cuts[-1]:
        cuts.append(back[cuts[-1]])
    return cuts[::-1]


def tail_lengths(length: int, window: int, cut: float = HARD_CUT) -> list[int]:
    """The last window of a partition: one padded sequence, or powers of two that need no padding, whichever costs less."""
    parts = [1 << k for k in range(length.bit_length() - 1, -1, -1) if length >> k & 1]
    return [length] if window - length <= cut * (len(parts) - 1) else parts


#: Lower-case Latin letters: composed already, and one unit to the tokenizer, apart from marks that follow them.
LATIN = re.compile("[a-zß-öø-ÿ]+")
MARKS = re.compile(r"[.,!?;:](?<=[a-zß-öø-ÿ].)[.,!?;:]*(?=[ \n]|$)")


class WordEncoder:
    """Ids of texts by a tokenizer that never joins across ASCII white space, one lookup a word.

    Words of a block that are not remembered are encoded in one call, told apart by a special token between them. The
    memory holds `limit` words at most; what is over is forgotten after its block, which changes nothing but speed.
    """

    def __init__(self, path: str, end_id: int, limit: int = 500_000, mark: str = "<|startoftext|>"):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.mark, self.mark_id = mark, self.tok.token_to_id(mark)
        self.end, self.limit, self.memory = np.array([end_id], "<u4").tobytes(), limit, {"": b""}
        self.ends = np.zeros(self.tok.get_vocab_size(), bool)
        self.ends[[i for t, i in self.tok.get_vocab().items() if t.endswith("</w>")]] = True
        self.stops = np.zeros(self.tok.get_vocab_size(), bool)
        self.stops[[i for t, i in self.tok.get_vocab().items() if re.fullmatch(r"[.!?]+(</w>)?", t)]] = True

    def _encode(self, text: str) -> np.ndarray:
        return np.array(self.tok.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4")

    def _marked(self, words: list[str]) -> dict[str, bytes]:
        ids = self._encode(self.mark.join(words))
        at = np.flatnonzero(ids == self.mark_id)
        if len(at) != len(words) - 1:  # a word holds the mark itself
            return {w: self._encode(w).tobytes() for w in words}
        raw, ends = ids.tobytes(), [*(at * 4).tolist(), len(ids) * 4]
        return {w: raw[a:b] for w, a, b in zip(words, [0, *(x + 4 for x in ends[:-1])], ends, strict=True)}

    def _letters(self, cores: list[str]) -> dict[str, bytes]:
        """Words of letters only are one unit to the tokenizer, so the ids of many in one call part at word ends."""
        ids = self._encode(" ".join(cores))
        ends = ((np.flatnonzero(self.ends[ids]) + 1) * 4).tolist()
        if len(ends) != len(cores):
            return self._marked(cores)
        raw = ids.tobytes()
        return {w: raw[a:b] for w, a, b in zip(cores, [0, *ends[:-1]], ends, strict=True)}

    def _fresh(self, words: list[str]) -> dict[str, bytes]:
        plain = [w for w in words if LATIN.fullmatch(w)]
        others = list(set(words).difference(plain))
        out: dict[str, bytes] = {}
        for a in range(0, len(plain), 4000):
            out |= self._letters(plain[a : a + 4000])
        for a in range(0, len(others), 2000):
            out |= self._marked(others[a : a + 2000])
        return out

    @staticmethod
    def dressed_down(text: str) -> str:
        """The same ids from fewer distinct words: Latin-1 texts in lower case, marks after letters set apart."""
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return text.replace("\n", " ")
        return MARKS.sub(r" \g<0>", text.lower()).replace("\n", " ")

    def __call__(self, texts: list[str]) -> list[np.ndarray]:
        split = [self.dressed_down(t).split(" ") for t in texts]
        fresh = self._fresh(list(set().union(*split) - self.memory.keys()))
        self.memory |= fresh
        get = self.memory.__getitem__
        out = [np.frombuffer(b"".join(map(get, ws)) + self.end, "<u4") for ws in split]
        if len(self.memory) > self.limit:
            for w in fresh:
                del self.memory[w]
        return out


def boundaries(ids: np.ndarray, ends: np.ndarray, end_costs: np.ndarray, stops: np.ndarray, hard_step: int) -> tuple[np.ndarray, np.ndarray]:
    """Cut positions of parts of documents end to end, with penalties: part ends, sentence ends, and inside long sentences."""
    cost = np.full(len(ids) + 1, np.inf)
    cost[np.flatnonzero(stops[ids]) + 1] = SENTENCE_CUT
    cost[ends] = end_costs
    cost[0] = 0
    marks = np.flatnonzero(np.isfinite(cost))
    gaps = np.diff(marks)
    long = gaps > hard_step
    for a, g in zip(marks[:-1][long].tolist(), gaps[long].tolist(), strict=True):
        cost[a + hard_step : a + g : hard_step] = HARD_CUT
    at = np.flatnonzero(np.isfinite(cost))
    return at, cost[at]


def pack_stream(docs: Iterator[tuple[int, np.ndarray]], stops: np.ndarray, window: int, block_tokens: int, first_id: int, hard_step: int = 64) -> Iterator[list[tuple]]:
    """Lists of piece rows; pieces are emitted as soon as their window is settled."""
    pending: list[tuple] = []  # (doc, start in document, ids, tokens of the document)
    held = 0
    seq = first_id

    def settle(last: bool) -> list[tuple]:
        nonlocal pending, held, seq
        rows: list[tuple] = []
        if not pending:
            return rows
        ends = np.cumsum([len(ids) for _, _, ids, _ in pending])
        end_costs = np.array([DOC_CUT if start + len(ids) == total else HARD_CUT for _, start, ids, total in pending])
        at, cost = boundaries(np.concatenate([ids for _, _, ids, _ in pending]), ends, end_costs, stops, hard_step)
        edges = [int(at[k]) for k in best_cuts(at, cost, window)]
        lengths = np.diff(edges).tolist()
        if last:
            lengths = [*lengths[:-1], *tail_lengths(lengths[-1], window)]
        else:
            lengths = lengths[:-1]
        k, into = 0, 0
        for length in lengths:
            filled = 0
            while filled < length:
                doc, start, ids, total = pending[k]
                take = min(length - filled, len(ids) - into)
                rows.append((doc, start + into, take, zlib.crc32(ids[into : into + take].tobytes()), total, seq, filled))
                filled += take
                into += take
                if into == len(ids):
                    k, into = k + 1, 0
            seq += 1
        rest = pending[k:]
        if rest and into:
            doc, start, ids, total = rest[0]
            rest[0] = (doc, start + into, ids[into:], total)
        pending, held = rest, sum(len(x[2]) for x in rest)
        return rows

    for doc, ids in docs:
        for a in range(0, len(ids), block_tokens):  # very long documents pass through in blocks
            part = ids[a : a + block_tokens]
            pending.append((doc, a, part, len(ids)))
            held += len(part)
            if held >= block_tokens:
                yield settle(False)
    yield settle(True)


def pack(docs: DataFrame, tokenizer_path: str | Callable[[], str], end_id: int = 2, window: int = 4096, block_tokens: int = 1 << 17, remember: int = 500_000, stay_warm: bool = True) -> DataFrame:
    """Pieces of every document of docs(doc_id, text): PIECES.

    Null and empty texts are one end id. Each id lies in exactly one piece; a sequence is `window` ids, or is padded
    to it, or has a power of two of ids. Repeated rows are packed as often as they come; other columns are ignored.
    An empty table gives no pieces. `remember`: words a
    worker keeps the ids of, beyond its task if it is to `stay_warm`: speed against memory. Sequence ids are unique: the input partition in the high bits.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        path = tokenizer_path() if callable(tokenizer_path) else tokenizer_path
        make = lambda: WordEncoder(path, end_id, remember)
        encoder = kept(f"encoder {path} {end_id}", make) if stay_warm else make()
        parts = (b.slice(a, 512) for b in batches for a in range(0, b.num_rows, 512))
        stream = (x for p in parts for x in zip(p.column(0).to_pylist(), encoder([t or "" for t in p.column(1).to_pylist()]), strict=True))
        types = [pa.int64()] * 7
        for rows in pack_stream(stream, encoder.stops, window, block_tokens, TaskContext.get().partitionId() << 33):
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=[x.split()[0] for x in PIECES.split(", ")])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lean(run), PIECES)
