"""Token ids of whole texts by a tokenizers file, with a bounded memo of text pieces.

Both kinds of vocabulary split a text before any merge, and no merge crosses a split,
so a piece between blanks always gets the same ids. The distinct pieces of a batch are
found by Arrow; the library merges each distinct word, which a bounded memo keeps. A
text outside the plain range goes to the library whole.
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Pieces, and words, that one worker process remembers; later new ones are merged each time.
MEMO_PIECES = 1_200_000
#: Text bytes of which the distinct pieces are found together.
BATCH_BYTES = 12 << 20
#: Letters, digits and blanks of the plain range, for the libraries' own splits. A zero, which
#: no plain text holds, ends a piece.
_L, _N, _S = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\xff", "0-9\xb2\xb3\xb9\xbc-\xbe", " \t-\r"
_SHORT = "'s|'t|'re|'ve|'m|'ll|'d"
_SPLITS = {
    "words": re.compile(f"\0|{_SHORT}|[{_L}]+|[{_N}]|[^{_S}{_L}{_N}\0]+"),
    "bytes": re.compile(f"\0|{_SHORT}| ?[{_L}]+| ?[{_N}]+| ?[^{_S}{_L}{_N}\0]+|[{_S}]+(?![^{_S}\0])|[{_S}]+"),
}
#: Beyond Latin-1, or controls that the libraries and this module could read differently.
_ODD = r"[\x00-\x02\x1c-\x1f\x{85}\x{a0}\x{100}-\x{10ffff}]"
_ODD_BYTES = _ODD + r"|[ \t-\r][ \t-\r]|\A[ \t-\r]|[ \t-\r]\z"


def _byte_letters() -> dict[int, str]:
    """Visible stand-ins that byte-level vocabularies use for the 256 bytes."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [x for x in range(256) if x not in plain]
    return {x: chr(x) for x in plain} | {x: chr(256 + i) for i, x in enumerate(rest)}


_LETTERS = _byte_letters()


def vocabulary_path(name: str) -> str:
    from cubeshelf import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """Ids of texts as unsigned 32-bit integers, equal to the library's own."""

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path)
        self.lib.encode_special_tokens = True
        if hasattr(self.lib.model, "_resize_cache"):  # the memos below make the library's own needless
            self.lib.model._resize_cache(0)
        split, folds = str(self.lib.pre_tokenizer), "Lowercase" in str(self.lib.normalizer)
        self.kind = "words" if folds and "behavior=Removed" in split else "bytes" if split.startswith("ByteLevel(add_prefix_space=False") and self.lib.normalizer is None else None
        self.words = _SPLITS.get(self.kind)
        # little-endian ids of pieces between blanks and of words; of "words" a word is a piece like any other
        self.piece: dict[str, bytes] = {}
        self.word: dict[str, bytes] = self.piece if self.kind == "words" else {}

    def whole(self, text: str | None) -> np.ndarray:
        """The library's ids of one text."""
        return np.asarray(self.lib.encode(text or "", add_special_tokens=False).ids, "<u4")

    def _merged(self, words: list[str]) -> dict[str, bytes]:
        """Ids of words, from the memo or merged by the library."""
        out = {}
        merge, room = self.lib.model.tokenize, MEMO_PIECES - len(self.word)
        for x in words:
            if (ids := self.word.get(x)) is not None:
                out[x] = ids
            else:
                if x.isascii() and x.isprintable():  # of these only the space has a stand-in
                    shown = _LETTERS[32] + x[1:] if x[0] == " " else x
                else:
                    shown = x.encode().decode("latin-1").translate(_LETTERS)
                out[x] = ids = array("I", [t.id for t in merge(shown)]).tobytes()
                if room > 0 and len(x) < 64:
                    self.word[x] = ids
                    room -= 1
        return out

    def _pieces(self, pieces: list[str]) -> list[bytes]:
        """Ids of distinct pieces; all new ones are split into words by one pass of the pattern."""
        known = list(map(self.piece.get, pieces))
        if None not in known:
            return known
        new = [k for k, x in enumerate(known) if x is None]
        letters, others = [], []
        for k in new:  # of letters alone: one word, whichever the split
            (letters if (x := pieces[k]).isascii() and x.isalpha() else others).append(x)
        if self.kind == "bytes":  # marks of _batch: a text's start, a line's start, else a space before
            letters = [" " + x for x in letters]
            shown = [x[1:] if x[:1] == "\x01" else "\n" + x[1:] if x[:1] == "\x02" else " " + x for x in others]
        else:
            shown = others
        split = self.words.findall("\0".join([*shown, ""]))
        ids = self._merged([*letters, *dict.fromkeys(x for x in split if x != "\0")])
        found = {x.removeprefix(" "): ids[x] for x in letters}
        at, mine = iter(others), []
        for x in split:
            if x == "\0":
                found[next(at)] = b"".join(mine)
                mine = []
            else:
                mine.append(ids[x])
        room = MEMO_PIECES - len(self.piece)
        for k in new:
            x = pieces[k]
            known[k] = found[x]
            if room > 0 and len(x) < 64:
                self.piece[x] = known[k]
                room -= 1
        return known

    def _batch(self, texts: pa.Array) -> list[np.ndarray]:
        if self.kind is None:
            return [self.whole(x) for x in texts.to_pylist()]
        odd = pc.match_substring_regex(texts, _ODD if self.kind == "words" else _ODD_BYTES)
        plain = texts.filter(pc.invert(odd))
        if self.kind == "words":
            pieces = pc.ascii_split_whitespace(pc.utf8_lower(plain))
        else:
            marked = pc.binary_join_element_wise(pa.scalar("\x01", plain.type), pc.replace_substring(plain, "\n", " \x02"), pa.scalar("", plain.type))
            pieces = pc.split_pattern(marked, " ")
        coded = pieces.flatten().dictionary_encode()
        known = pa.array(self._pieces(coded.dictionary.to_numpy(zero_copy_only=False).tolist()), pa.large_binary())
        # copied and joined by Arrow: piece codes to ids, ids of one text end to end
        offsets = pc.subtract(pieces.offsets, pieces.offsets[0])
        lists = (pa.LargeListArray if pa.types.is_large_list(pieces.type) else pa.ListArray).from_arrays(offsets, known.take(coded.indices))
        done = (np.frombuffer(x.as_buffer() or b"", "<u4") for x in pc.binary_join(lists, pa.scalar(b"", pa.large_binary())))
        if not pc.any(odd).as_py():
            return list(done)
        return [self.whole(texts[i].as_py()) if o else next(done) for i, o in enumerate(odd.to_pylist())]

    def encode_many(self, texts: pa.Array) -> Iterator[np.ndarray]:
        """Ids of each text in order; null counts as empty."""
        if isinstance(texts, pa.ChunkedArray):
            texts = texts.combine_chunks()
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        group = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False)) // BATCH_BYTES
        edges = np.flatnonzero(np.diff(group)) + 1
        for a, b in zip([0, *edges], [*edges, len(texts)], strict=True):
            yield from self._batch(texts.slice(a, b - a))


#: Encoders of this process by path, as many as there are vocabularies in use.
_LOADED: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _LOADED:
        _LOADED[path] = Encoder(path)
    return _LOADED[path]


def forget() -> None:
    """Give back what encoders of this process remember, before work that needs no tokens.

    An encoder and its memos refer to each other, so dropping the encoder alone frees nothing
    until the collector happens to run; the memos are emptied in place.
    """
    for known in _LOADED.values():
        known.word.clear()
        known.piece.clear()
    pa.default_memory_pool().release_unused()
