"""BPE encoding by backtracking over longest matches, and decoding by an offset table."""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator
from functools import cache

import ahocorasick
import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from .shared import portions

#: Stands for the end of a word, outside the alphabet of byte-level pieces.
_END = "\n"
#: Rows that leave a worker at a time; ids and decoded texts take several times the room of the texts.
OUT_ROWS = 256
#: Blanks on which libraries differ; a text that has one is left to the file's own normalizer.
_ODD_BLANKS = re.compile("[\x0b\x0c\x1c-\x1f\x85\xa0]")


class Codec:
    """Encoder and decoder of one tokenizer file of kind BPE.

    The file's own normalizer and splitter make pieces; a piece is then encoded exactly as repeated
    merging would, but by longest matches: an automaton over all tokens finds the longest token at each
    place, and a token is taken only if it is compatible with the one before, that is, if merging the two
    tokens' letters gives these two tokens again. Where nothing fits, the last token is exchanged for the
    next shorter one, and a place that has failed is not tried again, so the work is linear.
    """

    kept_words, kept_pairs = 120_000, 1 << 18

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        if model["type"] != "BPE" or model.get("byte_fallback") or model.get("continuing_subword_prefix") or model.get("unk_token") or model.get("dropout") or model.get("ignore_merges"):
            raise ValueError("only plain BPE models are read")
        lib = Tokenizer.from_file(path)
        self.normalizer, self.splitter = lib.normalizer, lib.pre_tokenizer
        self.separator = " " if spec.get("decoder") is None else None
        suffix = model.get("end_of_word_suffix") or ""
        self.suffix = suffix
        own = lambda t: t[: -len(suffix)] + _END if suffix and t.endswith(suffix) else t
        self.ids = {own(t): i for t, i in model["vocab"].items()}
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.specials = re.compile("|".join(re.escape(t) for t in sorted(self.added, key=len, reverse=True))) if self.added else None
        self.halves: dict[int, tuple[int, int, int]] = {}
        self.rank: dict[tuple[int, int], int] = {}
        for k, pair in enumerate(model["merges"]):
            a, b = (own(t) for t in (pair.split(" ") if isinstance(pair, str) else pair))
            if a.endswith(_END):
                continue
            whole = self.ids[a + b]
            key = self.ids[a], self.ids[b]
            self.rank.setdefault(key, k)
            self.halves.setdefault(whole, (*key, k))
        self.length = {i: len(t) for t, i in self.ids.items()}
        self.finder = ahocorasick.Automaton()
        for t, i in self.ids.items():
            self.finder.add_word(t, (len(t), i))
        self.finder.make_automaton()
        self.shorter: dict[int, int] = {}
        for t, i in self.ids.items():
            self.shorter[i] = next((self.ids[t[:n]] for n in range(len(t) - 1, 0, -1) if t[:n] in self.ids), -1)
        strings = {i: t for t, i in model["vocab"].items()} | {i: t for t, i in self.added.items()}
        sizes = np.zeros(max(strings) + 2, np.int64)
        parts = []
        for i in range(max(strings) + 1):
            piece = (strings[i] + " ").encode() if i in strings else b""
            parts.append(piece)
            sizes[i + 1] = len(piece)
        self.offsets, self.blob = np.cumsum(sizes), np.frombuffer(b"".join(parts), np.uint8)
        self.pairs: dict[tuple[int, int], bool] = {}
        self.young: dict[str, list[int]] = {}
        self.old: dict[str, list[int]] = {}
        self.pieces: dict[str, list[int]] = {}
        self.letters = {b: c for c, b in _bytes_by_letter().items()}
        kinds = [n["type"] for n in (spec["normalizer"] or {}).get("normalizers", [])]
        self.latin = kinds == ["NFC", "Replace", "Lowercase"]

    def forget(self) -> None:
        """Drop what was kept of words and pairs, so that a worker's later tasks have the room."""
        for kept in (self.young, self.old, self.pieces, self.pairs):
            kept.clear()

    def _edge(self, token: int, side: int) -> list[tuple[int, float]]:
        """The tokens that end (side 1) or start (side 0) ``token``, from its letter up, each with the rank of the merge that uses it up."""
        chain, until = [], float("inf")
        while True:
            chain.append((token, until))
            if token not in self.halves:
                return chain[::-1]
            until = self.halves[token][2]
            token = self.halves[token][side]

    def compatible(self, a: int, b: int) -> bool:
        """Whether merging the letters of ``a`` and ``b`` in order of rank gives ``a`` and ``b`` again."""
        known = self.pairs.get((a, b))
        if known is None:
            left, right = self._edge(a, 1), self._edge(b, 0)
            i = j = 0
            known = True
            while True:
                (x, used_x), (y, used_y) = left[i], right[j]
                across = self.rank.get((x, y), float("inf"))
                if across < used_x and across <= used_y:
                    known = False
                    break
                if used_x == used_y == float("inf"):
                    break
                if used_x <= used_y:
                    i += 1
                else:
                    j += 1
            if len(self.pairs) >= self.kept_pairs:
                self.pairs.clear()
            self.pairs[a, b] = known
        return known

    def encode_piece(self, piece: str) -> list[int]:
        text = piece + _END if self.suffix else piece
        if text in self.ids:
            return [self.ids[text]]
        n, known = len(text), self.pairs
        longest = [-1] * (n + 1)
        for end, (size, token) in self.finder.iter(text):
            # Of the matches that start at one place, the longest ends last.
            longest[end + 1 - size] = token
        out: list[int] = []
        failed: set[int] = set()
        at, token = 0, longest[0]
        while at < n:
            if token < 0:
                failed.add(at)
                if not out:
                    raise ValueError(f"no tokens make up {piece!r}")
                token = out.pop()
                at -= self.length[token]
                token = self.shorter[token]
                continue
            end = at + self.length[token]
            if end in failed or (out and not (known[out[-1], token] if (out[-1], token) in known else self.compatible(out[-1], token))):
                token = self.shorter[token]
                continue
            out.append(token)
            at, token = end, longest[end]
        return out

    def _piece(self, piece: str) -> list[int]:
        got = self.pieces.get(piece)
        if got is None:
            got = self.encode_piece(piece)
            if len(self.pieces) >= self.kept_words:
                self.pieces.clear()
            self.pieces[piece] = got
        return got

    def _split(self, word: str) -> list[str]:
        """The splitter's pieces of a word. Latin letters, alone or before one sign, are told apart here, since they are most of all words."""
        core, last = (word, "") if word.isalpha() else (word[:-1], word[-1])
        if core.isalpha() and max(core) < "\u0250" and (not last or (last.isascii() and last.isprintable() and not last.isalnum())):
            first = core if core.isascii() else "".join(self.letters[b] for b in core.encode())
            return [first, last] if last else [first]
        return [piece for piece, _ in self.splitter.pre_tokenize_str(word)]

    def _word(self, word: str) -> list[int]:
        """The ids of a word that isn't among the young ones; of two generations of words the older goes when the younger is full."""
        got = self.old.get(word)
        if got is None:
            got = [i for piece in self._split(word) for i in self._piece(piece)]
        if len(self.young) >= self.kept_words:
            self.old, self.young = self.young, {}
        self.young[word] = got
        return got

    def _words(self, text: str) -> list[str]:
        """The normalized text between its blanks. Texts of Latin-1 letters and plain blanks need lower case only."""
        if self.latin:
            try:
                text.encode("latin-1")
            except UnicodeEncodeError:
                pass
            else:
                if not _ODD_BLANKS.search(text):
                    return text.lower().split()
        return self.normalizer.normalize_str(text).split(" ")

    def _plain(self, text: str, out: list[int]) -> None:
        if text:
            for word in self._words(text):
                got = self.young.get(word)
                if got is None:
                    if not word:
                        continue
                    got = self._word(word)
                out += got

    def encode(self, text: str | None) -> np.ndarray:
        """The ids of a whole text; a null text counts as empty. Added tokens in the text are themselves."""
        out: list[int] = []
        if text:
            at = 0
            for m in self.specials.finditer(text) if self.specials else ():
                self._plain(text[at : m.start()], out)
                out.append(self.added[m[0]])
                at = m.end()
            self._plain(text[at:], out)
        return np.array(out, np.uint32)

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        """The tokens' strings in UTF-8 with a space between each two: slices of one blob, gathered at once."""
        ids = np.asarray(ids, np.int64)
        if not len(ids):
            return b""
        if ids.min() < 0 or ids.max() >= len(self.offsets) - 1:
            raise ValueError("an id is outside the vocabulary")
        starts, sizes = self.offsets[ids], self.offsets[ids + 1] - self.offsets[ids]
        ends = np.cumsum(sizes)
        return self.blob[np.arange(ends[-1]) + np.repeat(starts - ends + sizes, sizes)].tobytes()[:-1]

    def decode(self, ids: np.ndarray) -> str:
        return self.decode_bytes(ids).decode()

    def text_of(self, ids: np.ndarray) -> str:
        """The text that the ids stand for as far as the vocabulary keeps it: bytes again, a space after each word."""
        table, blanked = _bytes_by_letter(), []
        for token in self.decode(ids).split(" "):
            if token in self.added or not token:
                blanked.append(token.encode())
            else:
                core = token[: -len(self.suffix)] if self.suffix and token.endswith(self.suffix) else token
                blanked.append(bytes(table[c] for c in core) + (b" " if core is not token else b""))
        return b"".join(blanked).decode("utf-8", "replace").removesuffix(" ")


@cache
def _bytes_by_letter() -> dict[str, int]:
    """The public byte-level alphabet: printable bytes stand for themselves, the others for letters from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


_CODECS: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    """The codec of a file, built once in each process."""
    if path not in _CODECS:
        _CODECS[path] = Codec(path)
    return _CODECS[path]


def encoded(docs: DataFrame, path: str, text_col: str = "text", digests: bool = False) -> DataFrame:
    """``docs`` without its text, with ``n_tokens``, ``ids`` and ``decoded`` last.

    ``path`` names the tokenizer's file, which every machine has. With ``digests`` the last two are
    instead ``ids_sha256``, of the ids as little-endian 32-bit numbers, and ``decoded_sha256``. A null or
    empty text has no ids and decodes to the empty text. Columns of these names in ``docs`` are replaced;
    others pass through. One row in, one row out, without a shuffle.
    """
    names = {"n_tokens", "ids", "decoded", "ids_sha256", "decoded_sha256", text_col}
    kept = [c for c in docs.columns if c not in names]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = codec(path)
        for batch in portions(batches, OUT_ROWS):
            ids = [own.encode(t) for t in batch.pop(text_col)]
            batch["n_tokens"] = np.array([len(x) for x in ids], np.int64)
            if digests:
                batch["ids_sha256"] = [hashlib.sha256(x.astype("<u4").tobytes()).hexdigest() for x in ids]
                batch["decoded_sha256"] = [hashlib.sha256(own.decode_bytes(x)).hexdigest() for x in ids]
            else:
                batch["ids"] = [x.astype(np.int32) for x in ids]
                batch["decoded"] = [own.decode(x) for x in ids]
            yield batch
        own.forget()

    more = "string ids_sha256, string decoded_sha256".split(", ") if digests else ["array<int> ids", "string decoded"]
    columns = [F.lit(0).cast("long").alias("n_tokens"), *(F.lit(None).cast(x.split(" ")[0]).alias(x.split(" ")[1]) for x in more)]
    return docs.select(*kept, text_col).mapInPandas(run, docs.select(*kept, *columns).schema)
