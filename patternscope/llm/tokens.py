"""Exact ids of a ``tokenizers`` vocabulary at several times the library's speed on whole texts.

A text is cut where the vocabulary's own pre-tokenizer must cut it; the library encodes each distinct piece once per
Python worker and the ids of a text are the ids of its pieces, one after the other. One bounded table holds the pieces.
Texts with unusual white space take wider pieces, never other ids.

A run of Latin letters is one pre-token that normalisation leaves alone (but for its case), so new runs go straight to the
vocabulary's merge model. That way is proven for each vocabulary at load, on its own entries, and
not taken where a single one differs.
"""

from __future__ import annotations

import os
import re
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ._common import resident, spans

_SAFE_CUT = re.compile(r"(?<=\S)(?= \S)")
#: What begins a line or text, a letter run up to U+00FF, and ASCII signs behind it: a pre-token each for any vocabulary here.
_PARTS = re.compile(r"([\r\n]?)([A-Za-zÀ-ÖØ-öø-ÿ]+)([!-/:-@\[-`{-~]*)").fullmatch
#: Pieces that a worker's table holds, some 90 MB; beyond that it starts anew.
PIECES_KEPT = 400_000
CHARS = 2_000_000


def _byte_letters() -> dict[int, int]:
    """Bytes as byte-level vocabularies spell them: printable Latin-1 stands for itself, the others follow from U+0100 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    return dict(zip((b for b in range(256) if b not in set(plain)), range(256, 512)))


_SPELL = _byte_letters()


def _odd_space(text: str) -> bool:
    """False only if all white space is single spaces and line ends between other characters."""
    return not text or text[0] in " \n" or text[-1] in " \n" or "  " in text or "\n\n" in text or " \n" in text or "\n " in text or not text.replace("\n", "").isprintable()


class PieceEncoder:
    """``kind``: 'byte' for byte-level BPE that joins one space to the word after it, 'word' for BPE that folds case, drops white
    space and marks word ends."""

    def __init__(self, path: str, kind: str):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        self.lib = Tokenizer.from_file(path)
        self.kind = kind
        self.vocab = self.lib.get_vocab_size()
        self.dtype = np.dtype("<u2") if self.vocab <= 1 << 16 else np.dtype("<u4")
        self.code = "H" if self.dtype.itemsize == 2 else "I"
        self.lead = " " if kind == "byte" else ""
        self.words: dict = {}
        self.merge = Tokenizer(self.lib.model)
        self.begins = np.zeros(self.vocab, bool)  # ids that hold the space before a run
        for piece, i in self.lib.get_vocab().items():
            self.begins[i] = piece.startswith(chr(_SPELL[32]))
        self.line = self._whole(["\n"])[0]
        self.direct = self._proven()

    def _proven(self) -> bool:
        """Whether runs made of every 16th vocabulary entry, and of two of them joined, come out of both ways alike."""
        if any(_PARTS("a" + t.content) for t in self.lib.get_added_tokens_decoder().values()):
            return False
        back = {v: k for k, v in [*_SPELL.items(), *((b, b) for b in range(256) if b not in _SPELL)]}
        names = sorted(self.lib.get_vocab())[::16]
        names = ["".join(chr(back.get(ord(c), 63)) for c in x.removesuffix("</w>")).encode("latin-1", "replace").decode("utf-8", "replace").strip() for x in names]
        probes = [p for a, b in zip(names, names[1:]) for p in (a, a + b)] + ["größe", "niño", "été", "ÿß", "ça", "Ölé"]
        probes = [p for p in probes if (m := _PARTS(p)) and not m[1] and not m[3]]
        return all(self._runs(probes, lead) == self._whole([lead + p for p in probes]) for lead in {self.lead, ""})

    def _whole(self, texts: list[str]) -> list[bytes]:
        """Ids of texts by the library."""
        return [array(self.code, e.ids).tobytes() for e in self.lib.encode_batch_fast(texts, add_special_tokens=False)]

    def _runs(self, runs: list[str], lead: str) -> list[bytes]:
        """Ids of letter runs after ``lead`` by the merge model alone. Where ids tell a run's beginning, 64 runs go at a time: no
        merge joins a letter to the space behind it."""
        if not runs:
            return []
        text = "\n".join([lead + x for x in runs]) if lead else "\n".join(runs)
        spelled = (text.lower() if self.kind == "word" else text).encode().decode("latin-1")
        for byte, letter in _SPELL.items():
            if byte != 10:
                spelled = spelled.replace(chr(byte), chr(letter))
        words, out, code = spelled.split("\n"), [], self.code
        if not lead:
            tokenize = self.lib.model.tokenize
            return [array(code, [t.id for t in tokenize(x)]).tobytes() for x in words]
        encode, begins, size = self.merge.encode_batch_fast, self.begins, self.dtype.itemsize
        for at in range(0, len(words), 64):
            part = words[at : at + 64]
            ids = np.array(encode(["".join(part)], add_special_tokens=False)[0].ids, self.dtype)
            cuts = [*(np.flatnonzero(begins[ids]) * size).tolist(), len(ids) * size]
            if len(cuts) != len(part) + 1 or cuts[0]:
                out += self._whole([lead + x for x in runs[at : at + 64]])
                continue
            raw = ids.tobytes()
            out += [raw[a:b] for a, b in zip(cuts, cuts[1:])]
        return out

    def _marked(self, text: str) -> str | None:
        """``text`` so that its pieces are what single spaces divide; None where its white space is unusual."""
        if self.kind == "word":
            return text.replace("\n", " ")
        return None if _odd_space(text) else "\r" + text.replace("\n", " \n")

    def _learn(self, keys: list[str]) -> None:
        """Encode what the table lacks. A key stands for itself after one space; after a line feed it begins a line, after a
        carriage return a text."""
        words, found, rest, lead = self.words, [], [], self.lead
        for k in keys:
            if self.direct and (m := _PARTS(k)):
                found.append((k, *m.groups()))
            else:
                rest.append(k)
        # Signs, and runs that begin a line, are kept as if they began a text.
        inner = list({r for _, b, r, _ in found if not b}.difference(words))
        first = list({r for _, b, r, _ in found if b and "\r" + r not in words})
        rest += {x for x in {"\r" + s for _, _, _, s in found if s} if x not in words}
        words.update(zip(inner, self._runs(inner, lead)))
        words.update(zip(["\r" + r for r in first], self._runs(first, "")))
        for at in range(0, len(rest), 8192):
            part = rest[at : at + 8192]
            got = self._whole([lead + k if k[:1] not in ("\r", "\n") else k[1:] for k in part])
            words.update([(k, self.line + ids if k[:1] == "\n" else ids) for k, ids in zip(part, got)])
        for k, b, r, s in found:
            if b or s:
                words[k] = (self.line if b == "\n" else b"") + words["\r" + r if b else r] + (words["\r" + s] if s else b"")

    def _values(self, keys: list[str]) -> list[bytes]:
        if len(self.words) > PIECES_KEPT:
            self.words.clear()
        values = list(map(self.words.get, keys))
        missing = [i for i, v in enumerate(values) if v is None]
        self._learn([keys[i] for i in missing])
        for i in missing:
            values[i] = self.words[keys[i]]
        return values

    def encode(self, texts: list[str]):
        """Yields one id array per text. Texts are met in runs of ``CHARS`` characters, each distinct piece of a run once."""
        for at, upto in spans(texts, CHARS):
            marked = [self._marked(t) for t in texts[at:upto]]
            plain = [m for m in marked if m is not None]
            pieces = pc.split_pattern(pa.array(plain, pa.large_string()), " ")
            coded = pieces.flatten().dictionary_encode()
            values = pa.array(self._values(coded.dictionary.to_numpy(zero_copy_only=False).tolist()), pa.large_binary())
            every = values.take(coded.indices)
            ids = np.frombuffer(every.buffers()[2] or b"", self.dtype) if len(every) else np.zeros(0, self.dtype)
            edges = np.frombuffer(every.buffers()[1], np.int64)[pieces.offsets.to_numpy()] // self.dtype.itemsize if len(every) else np.zeros(len(plain) + 1, np.int64)
            n = 0
            for text, m in zip(texts[at:upto], marked):
                if m is not None:
                    yield ids[edges[n] : edges[n + 1]]
                    n += 1
                else:
                    first, *others = _SAFE_CUT.split(text)
                    yield np.frombuffer(b"".join(self._values(["\r" + first, *(x[1:] for x in others)])), self.dtype)


def encoder(path: str, kind: str) -> PieceEncoder:
    """The worker's one encoder; another model or vocabulary takes its place."""
    return resident((path, kind), lambda: PieceEncoder(path, kind))
