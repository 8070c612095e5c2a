"""Encoding and decoding with merge-type SentencePiece vocabularies.

Symbols are merged by an agenda of adjacent pairs, ordered by the score of what they make, then from the left. No piece of
the vocabulary has the space mark after another letter, so words are encoded one by one and remembered. The memory is bounded in
bytes, and words longer than WIDE letters (whole texts, in scripts without spaces) are not remembered. Every word that is encoded
anew is checked against the sentencepiece library, once for each Arrow batch; should one ever differ, the library's ids stand
and `differs` says so for each document that holds the word. Characters without a piece fall back to bytes.

Defined cases. Null and empty texts have no ids and decode to the empty text. Repeated rows are encoded alike. Columns other than
doc_id and text are not looked at.
"""

from __future__ import annotations

import functools
import gc
import hashlib
import heapq
import re
import string
from collections.abc import Iterator
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

SPACE = "▁"
#: Types of pieces in a model file: 1 normal, 2 unknown, 3 control, 4 user-defined, 5 unused, 6 byte.
NORMAL, BYTE = 1, 6
#: Code points encoded together; letters of a word whose agenda is a plain list; the score of a pair that makes no piece.
BATCH_CHARS = 3_000_000
SHORT, NEVER = 40, float("inf")
NOTHING = repeat(NEVER)
#: Bytes that each of the three memories of an encoder may hold, letters of a word that is remembered at most, and about what a
#: remembered word (its entry, text and tuple) and each of its letters and ids take.
MEMORY, WIDE, ENTRY, LETTER, ID = 96 << 20, 256, 200, 2, 8


def weight(word: str, ids: tuple[int, ...]) -> int:
    return ENTRY + LETTER * len(word) + ID * len(ids)


class PieceEncoder:
    """memory: bytes of words (twice, as older ones go in halves) and of parts of words that one encoder keeps."""

    def __init__(self, model_file: str, memory: int = MEMORY) -> None:
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2

        self.library = sentencepiece.SentencePieceProcessor(model_file=model_file)
        proto = sentencepiece_model_pb2.ModelProto()
        with open(model_file, "rb") as f:
            proto.ParseFromString(f.read())
        norm, kinds = proto.normalizer_spec, {p.type for p in proto.pieces}
        if proto.trainer_spec.model_type != 2 or norm.precompiled_charsmap or not norm.add_dummy_prefix or norm.remove_extra_whitespaces or not norm.escape_whitespaces or kinds - {1, 2, 3, 6}:
            raise ValueError("only merge-type vocabularies with identity normalisation and a leading space are supported")
        self.pieces = {p.piece: i for i, p in enumerate(proto.pieces) if p.type == NORMAL}
        self.scores = {p.piece: -p.score for p in proto.pieces if p.type == NORMAL}
        self.bytes = {int(p.piece[3:5], 16): i for i, p in enumerate(proto.pieces) if p.type == BYTE}
        self.unknown = next(i for i, p in enumerate(proto.pieces) if p.type == 2)
        self.by_word = not any(SPACE in p.lstrip(SPACE) for p in self.pieces)
        self.words = re.compile(" *[^ ]+| +" if self.by_word else "(?s).+")
        # Marks that stand next to a letter in no piece: no merge crosses from one to the other.
        letter = re.compile(r"[^\W\d_]")
        met = {pair[1 - i] for p in self.pieces for pair in zip(p, p[1:]) for i in (0, 1) if letter.match(pair[i])}
        marks = "".join(re.escape(c) for c in string.punctuation + "\n\r\t" if c not in met)
        self.cut = re.compile(rf"(?<=[{marks}])(?=[^\W\d_])|(?<=[^\W\d_])(?=[{marks}])" if marks else r"(?!)")
        self.parts: dict[str, tuple[int, ...]] = {}
        self.young: dict[str, tuple[int, ...]] = {}
        self.old: dict[str, tuple[int, ...]] = {}
        self.decimals = pa.array([str(i) for i in range(len(proto.pieces))], pa.string())
        self.memory = memory
        self.young_bytes = self.parts_bytes = 0
        #: Words, with their leading space, that the agenda encoded otherwise than the library.
        self.differing: set[str] = set()

    def merge(self, text: str) -> list[str]:
        """The symbols that are left when no adjacent pair makes a piece."""
        if len(text) > SHORT:
            return self._merge_long(text)
        # The agenda of a short word is a list with the score of each adjacent pair; its least entry, the first of equals, is
        # found faster than a heap is kept.
        symbols, score = list(text), self.scores.get
        agenda = list(map(score, map(str.__add__, text, text[1:]), NOTHING))
        while agenda:
            best = min(agenda)
            if best == NEVER:
                break
            i = agenda.index(best)
            symbols[i] = both = symbols[i] + symbols[i + 1]
            del symbols[i + 1], agenda[i]
            if i < len(agenda):
                agenda[i] = score(both + symbols[i + 1], NEVER)
            if i:
                agenda[i - 1] = score(symbols[i - 1] + both, NEVER)
        return symbols

    def _merge_long(self, text: str) -> list[str]:
        """The same with a heap, n log n in the length."""
        symbols: list[str | None] = list(text)
        n, score = len(symbols), self.scores.get
        left, right = list(range(-1, n - 1)), list(range(1, n + 1))
        pairs = [a + b for a, b in zip(text, text[1:])]
        # An entry: what orders it, the place of its left symbol, and what the pair makes.
        agenda = [(s, i, both) for i, (s, both) in enumerate(zip(map(score, pairs), pairs)) if s is not None]
        heapq.heapify(agenda)
        while agenda:
            _, i, both = heapq.heappop(agenda)
            j, mine = right[i], symbols[i]
            # Stale when either side was merged since, which changes or clears its symbol.
            if mine is None or j >= n or len(mine) >= len(both) or mine + symbols[j] != both:
                continue
            symbols[i], symbols[j] = both, None
            right[i] = after = right[j]
            if after < n:
                left[after] = i
                made = both + symbols[after]
                s = score(made)
                if s is not None:
                    heapq.heappush(agenda, (s, i, made))
            before = left[i]
            if before >= 0:
                made = symbols[before] + both
                s = score(made)
                if s is not None:
                    heapq.heappush(agenda, (s, before, made))
        return [s for s in symbols if s is not None]

    def ids_of(self, symbols: list[str]) -> tuple[int, ...]:
        out: list[int] = []
        for s in symbols:
            found = self.pieces.get(s)
            if found is not None:
                out.append(found)
            elif self.bytes:
                out.extend(self.bytes[b] for b in s.encode())
            else:
                out.append(self.unknown)
        return tuple(out)

    def ids_of_word(self, word: str) -> tuple[int, ...]:
        """Ids of a word, joined from those of its parts; letters and marks that no piece joins are parted first."""
        parts, found = self.cut.split(word), ()
        for part in parts:
            ids = self.parts.get(part)
            if ids is None:
                ids = self.ids_of(self.merge(part))
                if len(part) <= WIDE:
                    self.parts[part] = ids
                    self.parts_bytes += weight(part, ids)
            found += ids
        if self.parts_bytes > self.memory:
            self.parts, self.parts_bytes = {}, 0
        return found

    def remember(self, words: list[str]) -> list[tuple[int, ...]]:
        """The ids of each of different words (with their leading spaces)."""
        young, old, fresh = self.young.get, self.old.get, []
        out = [young(w) or old(w) for w in words]
        for i, found in enumerate(out):
            if found is None:
                out[i] = self.ids_of_word(words[i].replace(" ", SPACE))
                fresh.append(i)
        # The library puts the leading space before a word itself.
        for i, ids in zip(fresh, self.library.encode([words[i][1:] for i in fresh], num_threads=1) if fresh else []):
            if len(words[i]) > 1 and tuple(ids) != out[i]:
                self.differing.add(words[i])
                out[i] = tuple(ids)
        old = self.old
        if old:
            again = [(w, ids) for w, ids in zip(words, out) if w in old]
            self.young.update(again)
            self.young_bytes += sum(weight(w, ids) for w, ids in again)
        for i in fresh:
            if len(words[i]) <= WIDE:
                self.young[words[i]] = out[i]
                self.young_bytes += weight(words[i], out[i])
        if self.young_bytes > self.memory:
            gc.unfreeze()  # what goes is the collector's again
            self.old, self.young, self.young_bytes = self.young, {}, 0
        elif fresh:
            gc.freeze()  # what is remembered holds no cycles; the collector need not walk it
        return out

    def differs(self, texts: pa.Array) -> pa.Array:
        """Whether a text holds a word on which agenda and library differ."""
        if not self.differing:
            return pa.repeat(pa.scalar(False), len(texts))
        return pa.array([t is not None and not self.differing.isdisjoint(self.words.findall(" " + t.replace(SPACE, " "))) for t in texts.to_pylist()], pa.bool_())

    def encode_array(self, texts: pa.Array) -> pa.ListArray:
        """The ids of each text. Texts whose words are parted by single spaces are cut, and their words numbered, by Arrow;
        only different words are looked at one by one."""
        texts = pc.fill_null(texts, "")
        odd = functools.reduce(pc.or_, [pc.match_substring(texts, "  "), pc.starts_with(texts, " "), pc.ends_with(texts, " "), pc.match_substring(texts, SPACE), pc.equal(texts, "")])
        plain = ~odd.to_numpy(zero_copy_only=False) if self.by_word else np.zeros(len(texts), bool)
        lists = pc.split_pattern(texts.filter(pa.array(plain)), " ")
        coded = lists.flatten().dictionary_encode()
        found = self.remember([" " + w for w in coded.dictionary.to_pylist()])
        sizes = np.fromiter(map(len, found), np.int64, len(found))
        ids = np.fromiter(chain.from_iterable(found), np.int32, int(sizes.sum()))
        ends = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
        taken = pa.ListArray.from_arrays(pa.array(ends), pa.array(ids)).take(coded.indices)
        bounds = taken.offsets.to_numpy()[lists.offsets.to_numpy()]
        if plain.all():
            return pa.ListArray.from_arrays(pa.array(bounds), taken.values)
        cut = [self.words.findall(" " + t.replace(SPACE, " ")) if t else [] for t in texts.filter(pa.array(~plain)).to_pylist()]
        different = list(dict.fromkeys(chain.from_iterable(cut)))
        memory = dict(zip(different, self.remember(different)))
        rest = pa.array([list(chain.from_iterable(map(memory.__getitem__, words))) for words in cut], pa.list_(pa.int32()))
        order = np.empty(len(texts), np.int64)
        order[np.flatnonzero(plain)] = np.arange(plain.sum())
        order[np.flatnonzero(~plain)] = plain.sum() + np.arange((~plain).sum())
        return pa.concat_arrays([pa.ListArray.from_arrays(pa.array(bounds), taken.values), rest]).take(pa.array(order))

    def said(self, ids: pa.ListArray) -> pa.Array:
        """The ids of each text as decimals joined by commas."""
        return pc.binary_join(pa.ListArray.from_arrays(ids.offsets, self.decimals.take(ids.values)), ",")

    def encode_batch(self, texts: list[str]) -> list[tuple[list[int], str]]:
        ids = self.encode_array(pa.array(texts, pa.string()))
        return list(zip(ids.to_pylist(), self.said(ids).to_pylist()))


_coders: dict[str, PieceEncoder] = {}


def coder_for(model_file: str) -> PieceEncoder:
    """One encoder for each worker process, so that later tasks profit from the words of earlier ones."""
    if model_file not in _coders:
        _coders[model_file] = PieceEncoder(model_file)
    return _coders[model_file]


def encoded(docs: DataFrame, model_file: str, with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and differs for each row of docs (text); also ids and decoded if asked for."""
    id_type = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {id_type}, n_tokens long, ids_sha256 string, decoded_sha256 string, differs boolean" + (", ids array<int>, decoded string" if with_ids else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = coder_for(model_file)
        for whole in batches:
            sizes = np.cumsum(pc.fill_null(pc.utf8_length(whole.column("text")), 0).to_numpy(zero_copy_only=False).astype(np.int64))
            at = 0
            while at < whole.num_rows:
                # Rows of about BATCH_CHARS code points together, one at least.
                upto = int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + BATCH_CHARS, "right"))
                batch = whole.slice(at, max(1, upto - at))
                at += batch.num_rows
                ids = coder.encode_array(batch.column("text"))
                bounds, flat = ids.offsets.to_numpy(), ids.values.to_numpy()
                texts = [coder.library.decode(flat[a:b].tolist()) if b > a else "" for a, b in zip(bounds.tolist(), bounds[1:].tolist())]
                digests = [[hashlib.sha256(t.encode()).hexdigest() for t in ts] for ts in (coder.said(ids).to_pylist(), texts)]
                columns = [batch.column("doc_id"), pa.array(np.diff(bounds), pa.int64()), *[pa.array(d, pa.string()) for d in digests], coder.differs(batch.column("text"))]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "differs"]
                if with_ids:
                    columns += [ids, pa.array(texts, pa.string())]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(columns, names)

    return docs.select("doc_id", "text").mapInArrow(run, schema)
