"""Merge-type (BPE) piece encoding with a score-ordered agenda, and its decoding.

Text is prefixed and its spaces written as the visible space mark. No piece of the vocabulary has that mark after
another character (checked on loading), so no merge crosses from a word into the marks of the next one and
each run "marks + word" can be encoded alone, once per distinct run (a line feed has no piece, so it ends a run too). The agenda of a run holds its adjacent symbol pairs
that form a piece, ordered by score and then position; the best is merged and its two new neighbours enter. For many
runs at once the agendas advance in lock step over arrays: every step merges the head of each run's agenda.
Characters without a piece become byte pieces.

Each distinct run of an Arrow batch that was not seen before is checked against the sentencepiece library; a
difference raises. Decoding joins the pieces of the ids, reads byte pieces as UTF-8 and takes the prefix off; it is done once per distinct run too.
"""

from __future__ import annotations

import hashlib
import heapq
import os
import re

import numpy as np
import pyarrow as pa
from pyspark import SparkFiles
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankmesh.llm.common import map_texts

MARK = "▁"
NONE = np.int32(np.iinfo(np.int32).max)
RUN = re.compile(f"{MARK}*[^{MARK}\n]+|{MARK}+|\n")


class PieceModel:
    """Vocabulary of a merge-type sentencepiece model with byte fallback."""

    def __init__(self, path: str):
        import sentencepiece

        self.lib = sentencepiece.SentencePieceProcessor(model_file=path)
        n = self.lib.get_piece_size()
        pieces = self.lib.id_to_piece(list(range(n)))
        special = [self.lib.is_control(i) or self.lib.is_unknown(i) or self.lib.is_byte(i) or self.lib.is_unused(i) for i in range(n)]
        self.pieces = pieces
        self.byte_id = {int(p[3:5], 16): i for i, p in enumerate(pieces) if self.lib.is_byte(i)}
        self.id_byte = {i: b for b, i in self.byte_id.items()}
        self.unk, self.eos = self.lib.unk_id(), self.lib.eos_id()
        self.ends = {self.eos, self.lib.bos_id()}
        if any(re.search(f"[^{MARK}]{MARK}", p) for i, p in enumerate(pieces) if not special[i]):
            raise ValueError("a piece spans a word end; runs cannot be encoded alone")
        self.ids = {p: i for i, p in enumerate(pieces) if not special[i]}
        if any("\n" in p for p in self.ids):
            raise ValueError("a piece holds a line feed; runs cannot end there")
        score = np.array([self.lib.get_score(i) for i in range(n)])
        _, inverse = np.unique(-score, return_inverse=True)
        self.level = inverse.astype(np.int32)  # equal scores share a level: position decides
        self._pairs()
        self.cache: dict[str, str] = {}  # ids of a run, written as the digest needs them
        self.odd: dict[str, str] = {}  # decoded text of runs that do not decode to themselves

    def _pairs(self) -> None:
        """All (left, right) piece pairs whose join is a piece, as a sorted table for array look-ups."""
        keys, to = [], []
        for p, i in self.ids.items():
            for cut in range(1, len(p)):
                left, right = self.ids.get(p[:cut]), self.ids.get(p[cut:])
                if left is not None and right is not None:
                    keys.append(left * len(self.pieces) + right)
                    to.append(i)
        order = np.argsort(np.array(keys, dtype=np.int64))
        self.pair_key = np.append(np.array(keys, dtype=np.int64)[order], np.iinfo(np.int64).max)
        self.pair_to = np.append(np.array(to, dtype=np.int32)[order], np.int32(-1))

    # one run at a time: the plain agenda, used for very long runs and as the model of the array form
    def agenda(self, run: str) -> list[int]:
        n = len(run)
        sym: list[str | None] = list(run)
        prev, nxt = list(range(-1, n - 1)), [*range(1, n), -1]
        heap: list[tuple[int, int, str, str]] = []

        def offer(i: int, j: int) -> None:
            if i >= 0 and j >= 0 and sym[i] in self.ids and sym[j] in self.ids and (k := self.ids.get(sym[i] + sym[j])) is not None:
                heapq.heappush(heap, (int(self.level[k]), i, sym[i], sym[j]))

        for i in range(n - 1):
            offer(i, i + 1)
        while heap:
            _, i, left, right = heapq.heappop(heap)
            j = nxt[i]
            if sym[i] != left or j < 0 or sym[j] != right:
                continue
            sym[i], sym[j] = left + right, None
            nxt[i] = nxt[j]
            if nxt[j] >= 0:
                prev[nxt[j]] = i
            offer(prev[i], i)
            offer(i, nxt[i])
        out: list[int] = []
        for s in sym:
            if s is not None:
                out += self.of_symbol(s)
        return out

    def of_symbol(self, s: str) -> list[int]:
        i = self.ids.get(s)
        if i is not None:
            return [i]
        return [self.byte_id[b] for b in s.encode("utf-8", "surrogatepass")] if self.byte_id else [self.unk]

    def agendas(self, runs: list[str], longest: int = 48) -> list[list[int]]:
        """Ids of many runs; runs up to ``longest`` symbols advance together."""
        out: list[list[int] | None] = [None] * len(runs)
        by_length = sorted((i for i in range(len(runs)) if len(runs[i]) <= longest), key=lambda i: len(runs[i]))
        for at in range(0, len(by_length), 4096):
            part = by_length[at : at + 4096]
            for i, ids in zip(part, self._lock_step([runs[i] for i in part]), strict=True):
                out[i] = ids
        return [ids if ids is not None else self.agenda(run) for ids, run in zip(out, runs, strict=True)]

    def _levels(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = np.where((left >= 0) & (right >= 0), left.astype(np.int64) * len(self.pieces) + right, -1)
        at = np.searchsorted(self.pair_key, key)
        hit = self.pair_key[at] == key
        to = np.where(hit, self.pair_to[at], -1)
        return to, np.where(hit, self.level[to], NONE)

    def _lock_step(self, runs: list[str]) -> list[list[int]]:
        width, n = max(map(len, runs)), len(runs)
        # ids >= 0: pieces; below -1: characters without a piece; -1: nothing
        strange: dict[str, int] = {}
        sym = np.full((n, width + 1), -1, np.int32)
        for r, run in enumerate(runs):
            sym[r, : len(run)] = [self.ids[c] if c in self.ids else strange.setdefault(c, -2 - len(strange)) for c in run]
        to, level = self._levels(sym[:, :-1], sym[:, 1:])
        live = np.arange(n)
        done: list[np.ndarray | None] = [None] * n
        none = NONE
        while len(live):
            head = level.argmin(axis=1)
            best = level[np.arange(len(live)), head]
            over = best == none
            if over.any():
                for k in np.flatnonzero(over):
                    done[live[k]] = sym[k]
                go = ~over
                live, sym, to, level, head = live[go], sym[go], to[go], level[go], head[go]
                if not len(live):
                    break
            rows = np.arange(len(live))
            merged = to[rows, head]
            # close the gap to the right of the merged symbol: every live run loses one symbol, so one column goes
            shift = np.arange(sym.shape[1] - 1)[None, :] > head[:, None]
            sym = np.where(shift, sym[:, 1:], sym[:, :-1])
            sym[rows, head] = merged
            gap = shift[:, :-1]
            to = np.where(gap, to[:, 1:], to[:, :-1])
            level = np.where(gap, level[:, 1:], level[:, :-1])
            if not to.shape[1]:
                for k in rows:
                    done[live[k]] = sym[k]
                break
            for side in (-1, 0):
                i = head + side
                ok = (i >= 0) & (i < to.shape[1])
                t, lv = self._levels(sym[rows[ok], i[ok]], sym[rows[ok], i[ok] + 1])
                to[rows[ok], i[ok]], level[rows[ok], i[ok]] = t, lv
        back = {v: k for k, v in strange.items()}
        out = []
        for row in done:
            ids: list[int] = []
            for s in row.tolist():
                if s == -1:
                    break
                ids += [s] if s >= 0 else self.of_symbol(back[s])
            out.append(ids)
        return out

    def decode_pieces(self, ids: list[int]) -> str:
        """Text of ids, the space marks turned back, the prefix still on."""
        out, raw = [], bytearray()
        for i in ids:
            if i in self.id_byte:
                raw.append(self.id_byte[i])
                continue
            if raw:
                out.append(raw.decode("utf-8", "replace"))
                raw = bytearray()
            if i not in self.ends:
                out.append(self.pieces[i])
        if raw:
            out.append(raw.decode("utf-8", "replace"))
        return "".join(out).replace(MARK, " ")

    def learn(self, runs: list[str]) -> None:
        """Encode runs that are not in the cache, check them with the library, keep them."""
        for run, ids, ref in zip(runs, self.agendas(runs), self._library(runs), strict=True):
            if ids != ref:
                raise ValueError(f"agenda and library differ on {run!r}: {ids} {ref}")
            self.cache[run] = " ".join(map(str, ids))
            if (text := self.decode_pieces(ids)) != run.replace(MARK, " "):
                self.odd[run] = text

    def _library(self, runs: list[str]) -> list[list[int]]:
        # the library puts a mark before every text: one is taken off, or a line feed keeps it apart from the run
        marked = [run.startswith(MARK) for run in runs]
        got = self.lib.encode([run[1:].replace(MARK, " ") if m else f"\n{run}" for run, m in zip(runs, marked, strict=True)], num_threads=1)
        apart = len(self.lib.encode("\n"))
        return [([self.ids[MARK]] if m and len(run) == 1 else ids) if m else ids[apart:] for run, m, ids in zip(runs, marked, got, strict=True)]

    def encode(self, text: str) -> list[int]:
        """Ids of a text, without an end id."""
        ids: list[int] = []
        for run in RUN.findall(MARK + text.replace(" ", MARK)) if text else []:
            ids += self.agenda(run)
        return ids

    def decode(self, ids: list[int]) -> str:
        text = self.decode_pieces(ids)
        return text[1:] if text.startswith(" ") else text


_MODELS: dict[str, PieceModel] = {}


def model(path: str) -> PieceModel:
    if path not in _MODELS:
        _MODELS[path] = PieceModel(path if os.path.exists(path) else SparkFiles.get(os.path.basename(path)))
    return _MODELS[path]


def encode_batches(path: str, with_ids: bool = False, cache_entries: int = 600_000):
    """mapInArrow function: ``(doc_id, text)`` to digests (and ids)."""

    def over(batches):
        m = model(path)
        for batch in batches:
            ids_, texts = batch.column(0), batch.column(1)
            for at in range(0, batch.num_rows, 1024):
                split = [RUN.findall(MARK + t.replace(" ", MARK)) if t else [] for t in (x.as_py() for x in texts[at : at + 1024])]
                if len(m.cache) > cache_entries:
                    m.cache.clear()
                    m.odd.clear()
                fresh = list(set().union(*split).difference(m.cache))
                m.learn(fresh)
                cache, odd = m.cache, m.odd
                count, digest, decoded, numbers = [], [], [], []
                for runs in split:
                    ids = " ".join([cache[r] for r in runs] + [str(m.eos)])
                    text = "".join([odd.get(r, r) for r in runs] if odd else runs).replace(MARK, " ")[1:]
                    count.append(ids.count(" ") + 1)
                    digest.append(hashlib.sha256(ids.encode()).hexdigest())
                    decoded.append(hashlib.sha256(text.encode("utf-8", "surrogatepass")).hexdigest())
                    if with_ids:
                        numbers.append(np.fromstring(ids, np.int32, sep=" "))
                arrays = [ids_.slice(at, len(split)), pa.array(count, pa.int64()), pa.array(digest), pa.array(decoded)]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    ends = np.concatenate([[0], np.cumsum(count)]).astype(np.int32)
                    arrays.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(numbers))))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(arrays, names)

    return over


def encode_documents(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, cache_entries: int = 600_000) -> DataFrame:
    """Encode every whole text (end id only) and decode it again.

    Returns ``doc_id, n_tokens, ids_sha256, decoded_sha256`` and, if asked, ``ids``. A null text counts as empty:
    one end id, an empty decoded text. Repeated rows give repeated results, an empty table an empty one;
    other columns are ignored. ``model_path`` must be readable on the executors (or sent with ``addFile``).
    ``cache_entries`` bounds the runs that a worker remembers (about 260 bytes each).
    """
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return map_texts(src, encode_batches(model_path, with_ids, cache_entries), schema)
