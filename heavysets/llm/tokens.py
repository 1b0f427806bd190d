"""Token ids of whole columns of text, by the tokenizers library.

Both public vocabularies cut a text at single blanks before they merge, so the ids of a text are those of its
pieces in order. A batch is cut into pieces and dictionary-encoded by Arrow; each distinct piece is encoded
once, and what was found is kept in a bounded memory for the batches that follow. A piece of letters only is
one pre-token and goes straight to the library's BPE model; any other piece goes through the library's whole
chain. Texts for which cutting at blanks would not be safe (special tokens spelled out, blanks beside other
white space under the byte-level vocabulary) are encoded whole.
"""

from __future__ import annotations

import os
import unicodedata

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .common import resident

#: All of Unicode's white space and the separators that Python counts as such.
SPACE = "[" + "".join(map(chr, [*range(9, 14), *range(28, 33), 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000])) + "]"
_UNSAFE = {"word": r"<\|", "byte": rf"<\||^ | $| {SPACE}|{SPACE} "}
REMEMBERED = 400_000


def _byte_letters() -> dict[int, int]:
    """The byte-level alphabet: printable bytes stand for themselves, the others for code points from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: b for b in plain} | {b: 256 + i for i, b in enumerate(rest)}


def encoder(path: str, kind: str) -> Encoder:
    """One encoder for each worker process, vocabulary file and kind."""
    return resident(("encoder", path, kind), lambda: Encoder(path, kind))


class Encoder:
    """kind: ``word`` for a lower-casing vocabulary that drops white space, ``byte`` for a byte-level one."""

    def __init__(self, path: str, kind: str, remembered: int = REMEMBERED):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.kind, self.remembered = kind, remembered
        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.letters = _byte_letters()
        self.new: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()

    def _piece(self, piece: str, lead: str) -> bytes | None:
        """Ids of a piece that is one pre-token; None for others."""
        if not piece.isalpha():
            return None
        if not piece.isascii():
            if self.kind == "word" and not (unicodedata.is_normalized("NFC", piece) and piece == piece.lower()):
                return None
            piece = piece.encode().decode("latin-1").translate(self.letters)
        return np.array([t.id for t in self.model.tokenize(lead + piece)], dtype="<u4").tobytes()

    def _look_up(self, distinct: list[str], lead: bool) -> list[bytes]:
        mark, blank = ("Ġ", " ") if lead else ("", "")
        out, other = [], []
        for i, piece in enumerate(distinct):
            key = blank + piece
            got = self.new.get(key)
            if got is None:
                got = self.old.get(key)
                if got is None:
                    got = self._piece(piece, mark)
                if got is None:
                    other.append(i)
                else:
                    self.new[key] = got
            out.append(got)
        for at in range(0, len(other), 5000):
            part = other[at : at + 5000]
            for i, x in zip(part, self.tokenizer.encode_batch_fast([blank + distinct[i] for i in part], add_special_tokens=False), strict=True):
                out[i] = self.new[blank + distinct[i]] = np.array(x.ids, dtype="<u4").tobytes()
        if len(self.new) > self.remembered:
            self.old, self.new = self.new, {}
        return out

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the rows one after the other, and where each row's begin (one more than rows). Null: none."""
        column = pc.fill_null(column, "")
        rows = len(column)
        unsafe = pc.match_substring_regex(column, _UNSAFE[self.kind]).to_numpy(zero_copy_only=False)
        where = np.flatnonzero(unsafe)
        apart = {i: self.whole(column[i].as_py()) for i in where.tolist()}
        if len(where):
            column = pc.if_else(pa.array(unsafe), "", column)
        if self.kind == "word":
            column = pc.replace_substring_regex(pc.ascii_lower(column), r"([a-z])([.,])([ \n]|$)", r"\1 \2\3")
        lists = pc.split_pattern(column, " ")
        codes = lists.flatten().dictionary_encode()
        index = codes.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        begin = lists.offsets.to_numpy()
        begin = (begin - begin[0]).astype(np.int64)
        distinct = codes.dictionary.to_pylist()
        found = self._look_up(distinct, self.kind == "byte")
        if self.kind == "byte" and rows:  # the first piece of a text has no blank before it
            first, code = np.unique(index[begin[:-1]], return_inverse=True)
            index[begin[:-1]] = len(found) + code
            found = found + self._look_up([distinct[i] for i in first], False)
        sizes = np.fromiter(map(len, found), np.int64, len(found)) // 4
        flat = np.frombuffer(b"".join(found), dtype="<u4")
        starts = np.cumsum(sizes) - sizes
        each = sizes[index]
        ends = np.cumsum(each)
        total = int(ends[-1]) if len(ends) else 0
        ids = flat[np.repeat(starts[index] - (ends - each), each) + np.arange(total)]
        offsets = np.concatenate(([0], ends))[begin]
        if apart:
            parts, sizes, at = [], np.diff(offsets), 0
            for i in where.tolist():
                parts += [ids[offsets[at] : offsets[i]], got := np.frombuffer(apart[i], dtype="<u4")]
                sizes[i], at = len(got), i + 1
            ids = np.concatenate([*parts, ids[offsets[at] :]])
            offsets = np.concatenate(([0], np.cumsum(sizes)))
        return ids, offsets
