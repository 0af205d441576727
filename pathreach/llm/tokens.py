"""Fast exact encoding of whole texts with a byte-level BPE tokenizer.

The tokenizer cuts a text at fixed places before it merges anything. Two of these
are safe to find without it: in front of a single space or line feed between two
non-space characters, and behind such a line feed. So a batch of texts is cut there
by Arrow, every distinct piece is encoded once by the library, and the ids are put
together again by Arrow lookups. A piece of letters only is one unit of the
tokenizer's own cut, so its merge model is asked directly, for many pieces at once with
a letter between them that it merges with nothing; other pieces go through the whole
tokenizer. Texts for which the cut could differ (runs of white space,
other white space characters, special tokens) are encoded whole.
"""

from __future__ import annotations

import os
from array import array
from codecs import charmap_decode
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BPE_FILE = "byte_bpe_50k.json"
#: Bytes of text that are encoded at once, and pieces that a worker remembers.
BATCH_BYTES = 6_000_000
MEMORY = 400_000
_CUT = "\x00"
#: Where the cut could differ: white space other than single spaces and line feeds inside a
#: text, special tokens, the sign that marks cuts.
_ODD = r"[\t\x0b-\r\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]|[ \n][ \n]|^[ \n]|[ \n]$|<\||\x00"
#: Pieces of letters only, and those with a mark behind them.
_LETTERS, _MARKED = (r"^ ?[A-Za-zÀ-ÖØ-öø-ÿ]+" + end for end in ("$", "[,.]$"))
#: Pieces of letters that the merge model takes as one text.
TOGETHER = 32
#: Texts that go to the merge model at once.
BLOCK = 500


def tokenizer_path(name: str = BPE_FILE) -> str:
    from pathreach import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> dict[int, int]:
    """The byte-to-letter table of byte-level vocabularies: printable Latin-1 stands for
    itself, the other bytes take the letters from U+0100 on."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = (b for b in range(256) if b not in plain)
    return {b: 0x100 + i for i, b in enumerate(rest)}


class PieceEncoder:
    """Encodes many texts; made once per task, or once per worker (`worker_encoder`)."""

    def __init__(self, path: str | None = None):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path or tokenizer_path())
        self.merge = Tokenizer(self.tokenizer.model)
        letters = _byte_letters()
        self.letters = "".join(chr(letters.get(b, b)) for b in range(256))
        model, vocab, between = self.tokenizer.model, self.tokenizer.get_vocab(with_added_tokens=False), self.letters[0]
        alone = between in vocab and sum(between in token for token in vocab) == 1
        plain = not (model.dropout or model.ignore_merges or model.continuing_subword_prefix or model.end_of_word_suffix)
        self.between = vocab[between] if alone and plain else None
        self.pieces, self.ids = pa.array([], pa.string()), pa.array([], pa.binary())
        self.mark = {c: self.tokenizer.encode(c, add_special_tokens=False).ids[0] for c in ",."}

    def _whole(self, texts: list[str]) -> list[bytes]:
        coded = self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)
        return [array("i", e.ids).tobytes() for e in coded]

    def _units(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words that are one unit each, and how many each has."""
        step = 1 if self.between is None else TOGETHER
        texts = [charmap_decode("\0".join(words[i : i + step]).encode(), "strict", self.letters)[0] for i in range(0, len(words), step)]
        ids, sizes = [], []
        for i in range(0, len(texts), BLOCK):  # the library's answers are large
            coded = [e.ids for e in self.merge.encode_batch_fast(texts[i : i + BLOCK], add_special_tokens=False)]
            if self.between is None:
                sizes.append(np.array([len(x) for x in coded], np.int64))
                ids.append(np.fromiter(chain.from_iterable(coded), np.int32))
                continue
            for x in coded:
                x.append(self.between)
            flat = np.fromiter(chain.from_iterable(coded), np.int32)
            sizes.append(np.diff(np.flatnonzero(flat == self.between), prepend=-1) - 1)
            ids.append(flat[flat != self.between])
        return np.concatenate([np.zeros(0, np.int32), *ids]), np.concatenate([np.zeros(0, np.int64), *sizes])

    def _encode_new(self, pieces: pa.Array) -> pa.Array:
        """The ids of each piece, as binary."""
        plain, marked = (pc.match_substring_regex(pieces, x).to_numpy(zero_copy_only=False) for x in (_LETTERS, _MARKED))
        letters = plain | marked
        others = self._whole(pieces.filter(pa.array(~letters)).to_pylist())
        ends = pieces.filter(pa.array(marked))
        bare = pc.replace_with_mask(pieces, pa.array(marked), pc.utf8_slice_codeunits(ends, 0, -1))
        ids, own = self._units(bare.filter(pa.array(letters)).to_pylist())
        behind = marked[letters].astype(np.int64)
        sizes = np.zeros(len(pieces), np.int64)
        sizes[letters], sizes[~letters] = own + behind, [len(x) // 4 for x in others]
        out = np.empty(int(sizes.sum()), np.int32)
        of_letters = np.repeat(letters, sizes)
        of_marks = np.zeros(len(out), bool)
        of_marks[of_letters] = np.repeat(np.tile([False, True], len(own)), np.stack([own, behind], 1).ravel())
        out[of_letters & ~of_marks], out[~of_letters] = ids, np.frombuffer(b"".join(others), np.int32)
        out[of_marks] = np.where(pc.ends_with(ends, ",").to_numpy(zero_copy_only=False), self.mark[","], self.mark["."])
        ends = np.concatenate(([0], np.cumsum(sizes))) * 4
        return pa.Array.from_buffers(pa.binary(), len(pieces), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(out)])

    def _lookup(self, pieces: pa.Array) -> pa.Array:
        """Places of distinct pieces in `self.ids`; new ones are encoded and remembered."""
        if len(self.pieces) > MEMORY:
            self.pieces, self.ids = self.pieces.slice(0, 0), self.ids.slice(0, 0)
        place = pc.index_in(pieces, self.pieces)
        new = pieces.filter(pc.is_null(place))
        at = len(self.pieces)
        self.ids = pa.concat_arrays([self.ids, self._encode_new(new)])
        self.pieces = pa.concat_arrays([self.pieces, new])
        return pc.replace_with_mask(place, pc.is_null(place), pa.array(np.arange(at, at + len(new), dtype=np.int32)))

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """String array (null: empty) -> (all ids as int32, offset of each text's ids)."""
        texts = pc.fill_null(texts, "")
        odd = pc.match_substring_regex(texts, _ODD).to_numpy(zero_copy_only=False)
        plain = texts.filter(pa.array(~odd)) if odd.any() else texts
        # every piece keeps the space in front of it; a line feed is a piece
        cut = pc.replace_substring(pc.replace_substring(plain, " ", _CUT + " "), "\n", f"{_CUT}\n{_CUT}")
        lists = pc.split_pattern(cut, _CUT)
        coded = lists.flatten().dictionary_encode()
        place = self._lookup(coded.dictionary).take(coded.indices)
        known = self.ids.take(place)
        ids = np.frombuffer(known.buffers()[2] or b"", np.int32) if len(known) else np.zeros(0, np.int32)
        ends = np.frombuffer(known.buffers()[1], np.int32)[: len(known) + 1] // 4 if len(known) else np.zeros(1, np.int32)
        first = np.concatenate(([0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64))))
        offsets = ends[first].astype(np.int64)
        ids = ids[: int(offsets[-1])]
        if not odd.any():
            return ids, offsets
        others = [np.frombuffer(b, np.int32) for b in self._whole(texts.filter(pa.array(odd)).to_pylist())]
        sizes = np.zeros(len(texts), np.int64)
        sizes[~odd] = np.diff(offsets)
        sizes[odd] = [len(x) for x in others]
        is_plain = np.repeat(~odd, sizes)
        out = np.empty(int(sizes.sum()), np.int32)
        out[is_plain] = ids
        out[~is_plain] = np.concatenate(others)
        return out, np.concatenate(([0], np.cumsum(sizes)))


@lru_cache(maxsize=1)
def worker_encoder(path: str | None = None) -> PieceEncoder:
    """The encoder of this worker: its tasks share the tokenizer and the remembered pieces."""
    return PieceEncoder(path)


def text_slices(batches: Iterator[pa.RecordBatch], text: str = "text") -> Iterator[pa.RecordBatch]:
    """Record batches cut into slices of about BATCH_BYTES of text (one row at least)."""
    for batch in batches:
        column = batch.column(batch.schema.get_field_index(text))
        group = np.cumsum(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)) // BATCH_BYTES
        cuts = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if b > a:
                yield batch.slice(a, b - a)
