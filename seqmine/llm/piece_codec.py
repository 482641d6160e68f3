"""Merge-type piece encoding by a table of last tokens, and decoding.

A merge tokenizer gives every prefix of a text its own encoding, and that encoding's last token is unique: it is
the one dictionary match ending there that may stand after the last token of the prefix before it. So one walk
of a dictionary automaton fills a table of last tokens, each candidate checked against its neighbour only, and
the ids are read backwards from the end. Whether two tokens may stand side by side is found by merging the two
alone, once a pair."""

from __future__ import annotations

import hashlib
import heapq
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from seqmine.llm.common import Memo, table, tidy

SPACE = "▁"
#: Entries in each generation of a worker's caches of words and of token pairs.
CACHE_WORDS, CACHE_PAIRS = 350_000, 600_000
ENCODED = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


class PieceCodec:
    """Encoder and decoder over a trained piece model's vocabulary and scores."""

    def __init__(self, path: str):
        import ahocorasick
        from sentencepiece import sentencepiece_model_pb2

        model = sentencepiece_model_pb2.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        kinds = sentencepiece_model_pb2.ModelProto.SentencePiece
        self.piece = [p.piece for p in model.pieces]
        self.byte = {int(p.piece[3:5], 16): i for i, p in enumerate(model.pieces) if p.type == kinds.BYTE}
        self.byte_of = {i: b for b, i in self.byte.items()}
        self.kept = {p.piece: i for i, p in enumerate(model.pieces) if p.type == kinds.NORMAL}
        self.score = [p.score for p in model.pieces]
        self.eos = next(i for i, p in enumerate(model.pieces) if p.piece == "</s>")
        self.silent = {i for i, p in enumerate(model.pieces) if p.type == kinds.CONTROL}
        # Scores that several pieces share leave the merge order to the place in the text; their letters are merged directly.
        seen: dict[float, int] = {}
        for i in self.kept.values():
            seen[self.score[i]] = seen.get(self.score[i], 0) + 1
        self.tied = {p for p, i in self.kept.items() if len(p) > 1 and seen[self.score[i]] > 1}
        self.tied_rest = [t for t in self.tied if t.strip(SPACE)]
        automaton = ahocorasick.Automaton()
        for p, i in self.kept.items():
            if [*self.merge(p)] == [i]:  # others never come out of merging
                automaton.add_word(p, (len(p), i))
        automaton.make_automaton()
        self.automaton = automaton
        inner = {c for p in self.kept for c in p[1:]}
        #: Characters that no piece holds after another character: texts fall apart before them.
        self.space_starts = SPACE not in {c for p in self.kept for c in p.lstrip(SPACE)[1:]}
        self.lone_newline = "\n" not in inner and not any(p != "\n" and "\n" in p for p in self.kept)
        self.fits = Memo(self._fits, CACHE_PAIRS)
        self.words = Memo(self._word, CACHE_WORDS)

    def merge(self, text: str) -> list[int]:
        """Ids by repeated best merge, the reference for small texts and for tied scores."""
        kept, score = self.kept, self.score
        parts: list[str | None] = list(text)
        after = [*range(1, len(parts)), -1]
        before = [*range(-1, len(parts) - 1)]
        heap = [(-score[i], k, parts[k] + parts[k + 1]) for k in range(len(parts) - 1) if (i := kept.get(parts[k] + parts[k + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            _, k, joined = heapq.heappop(heap)
            if parts[k] is None or after[k] < 0 or parts[k] + parts[after[k]] != joined:
                continue
            gone = after[k]
            parts[k], parts[gone] = joined, None
            after[k] = after[gone]
            if after[k] >= 0:
                before[after[k]] = k
            for a in (before[k], k):
                if a >= 0 and after[a] >= 0 and (i := kept.get(new := parts[a] + parts[after[a]])) is not None:
                    heapq.heappush(heap, (-score[i], a, new))
        out: list[int] = []
        for p in parts:
            if p is not None:
                out += [self.kept[p]] if p in self.kept else [self.byte[b] for b in p.encode()]
        return out

    def _fits(self, pair: tuple[int, int]) -> bool:
        return self.merge(self.piece[pair[0]] + self.piece[pair[1]]) == [*pair]

    def segment(self, text: str) -> list[int]:
        """Ids of a text without dummy prefix (spaces already replaced)."""
        if SPACE + SPACE in text or any(t in text for t in self.tied_rest):
            return self.merge(text)
        return self._table(text)

    def _table(self, text: str) -> list[int]:
        n, fits = len(text), self.fits
        last, width = [-1] * n, [1] * n
        for end, (size, token) in self.automaton.iter(text):
            if last[end] >= 0:
                continue
            start = end - size
            if start < 0 or last[start] < 0 or fits[last[start], token]:
                last[end], width[end] = token, size
        out, at = [], n - 1
        while at >= 0:
            if last[at] >= 0:
                out.append(last[at])
            else:  # a character outside the dictionary
                out.extend(self.byte[b] for b in reversed(text[at].encode()))
            at -= width[at]
        out.reverse()
        return out

    def _word(self, word: str) -> tuple[int, bytes, bytes]:
        """(number of ids, their decimals each after a space, decoded UTF-8) of one unit of a text."""
        ids = self.segment(word)
        return len(ids), "".join([f" {i}" for i in ids]).encode(), self._spell(ids)

    def _spell(self, ids: list[int]) -> bytes:
        return b"".join([bytes((self.byte_of[i],)) if i in self.byte_of else b"" if i in self.silent else self.piece[i].replace(SPACE, " ").encode() for i in ids])

    def units(self, text: str) -> list[str]:
        """Parts of a text (with its dummy prefix, spaces replaced) that no piece joins: cut before runs of the
        space mark and around newlines, where the vocabulary allows it."""
        marked = SPACE + text.replace(" ", SPACE)
        if not self.space_starts:
            return [marked]
        lines = marked.split("\n") if self.lone_newline else [marked]
        out: list[str] = []
        for k, line in enumerate(lines):
            if k:
                out.append("\n")
            parts = line.split(SPACE)
            if parts[0]:
                out.append(parts[0])
            if "" in parts[1:]:  # runs of marks stay before the word they lead
                run = ""
                for p in parts[1:]:
                    run += SPACE
                    if p:
                        out.append(run + p)
                        run = ""
                if run:
                    out.append(run)
            else:
                out.extend([SPACE + p for p in parts[1:]])
        return out

    def encode(self, text: str) -> list[int]:
        """Ids of a text with an end id; an empty text has the end id only."""
        if not text:
            return [self.eos]
        return [i for u in self.units(text) for i in self.segment(u)] + [self.eos]

    def decode(self, ids: list[int]) -> str:
        """Text of ids: bytes are joined (malformed ones become U+FFFD) and the dummy prefix goes."""
        text = self._spell(ids).decode("utf-8", "replace")
        first = next((i for i in ids if i not in self.silent), None)
        return text[1:] if first is not None and first not in self.byte_of and self.piece[first].startswith(SPACE) else text

    def digests(self, text: str) -> tuple[int, str, str]:
        """(number of ids, SHA-256 of the decimal ids, SHA-256 of the decoded text), unit by unit."""
        if not text:
            return 1, hashlib.sha256(str(self.eos).encode()).hexdigest(), hashlib.sha256(b"").hexdigest()
        words = list(map(self.words.__getitem__, self.units(text)))
        listed = b"".join([w[1] for w in words])[1:] + b" %d" % self.eos
        spelled = b"".join([w[2] for w in words])[1:]
        return sum([w[0] for w in words]) + 1, hashlib.sha256(listed).hexdigest(), hashlib.sha256(spelled).hexdigest()


@lru_cache(maxsize=2)
def codec(path: str) -> PieceCodec:
    return PieceCodec(path)


def encode_documents(docs: DataFrame, model_path: str) -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256, decoded_sha256 of its whole text (null: empty). Null ids stay null; rows
    that repeat are coded alike, each by itself; other columns are not read; an empty table gives no rows."""

    def run(batches):
        c = codec(model_path)
        for batch in batches:
            made = [c.digests(t or "") for t in batch.column(1).to_pylist()]
            n, ids, text = zip(*made, strict=True) if made else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(text, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), ENCODED)


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from seqmine import _tokenizer_assets

    return encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
