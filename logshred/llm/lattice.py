"""Piece lattices over many short byte strings at once, for a fixed public vocabulary.

A lattice is a list of arcs (unit, begin, end, piece). All units of a chunk are walked together, one end position after
the other, so a forward pass costs a few array operations a position, not a Python loop a character.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from .text import Hasher

DEFAULT_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
_SPACE = "▁"


@dataclass
class Vocabulary:
    """Pieces of a SentencePiece model as bytes, the mark of a space as a space; ids and scores are the model's."""

    pieces: list[bytes]
    scores: np.ndarray
    is_byte: np.ndarray
    usable: np.ndarray

    @classmethod
    def load(cls, path: str = DEFAULT_MODEL) -> Vocabulary:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces, is_byte, usable = [], [], []
        for i in range(sp.get_piece_size()):
            p = sp.id_to_piece(i)
            is_byte.append(sp.is_byte(i))
            usable.append(not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)))
            pieces.append(bytes([int(p[3:5], 16)]) if is_byte[-1] else p.replace(_SPACE, " ").encode())
        return cls(pieces, np.array([sp.get_score(i) for i in range(len(pieces))]), np.array(is_byte), np.array(usable))

    def __post_init__(self) -> None:
        self.byte_id = np.zeros(256, np.int64)
        for i in np.flatnonzero(self.is_byte):
            self.byte_id[self.pieces[i][0]] = i
        lens = np.array([len(p) for p in self.pieces])
        ids = np.flatnonzero(self.usable)
        text = np.frombuffer(b"".join(self.pieces[i] for i in ids), np.uint8)
        ends = np.cumsum(lens[ids])
        hashes = Hasher().load(text).spans(ends - lens[ids], ends)
        self.tables = {}
        for n in np.unique(lens[ids]):
            at = np.flatnonzero(lens[ids] == n)
            at = at[np.argsort(hashes[at])]
            self.tables[int(n)] = (hashes[at], ids[at])
        usable = [self.pieces[i] for i in ids]
        #: no piece has a space behind another character, or a line feed beside one: units can be cut there
        self.cut_spaces = not any(b" " in p.lstrip(b" ") for p in usable)
        self.cut_lines = not any(b"\n" in p and len(p) > 1 for p in usable)
        self.lens = lens
        self.flat = np.frombuffer(b"".join(self.pieces), np.uint8)
        self.flat_at = np.concatenate([[0], np.cumsum(lens)])


def char_length(lead: np.ndarray) -> np.ndarray:
    """Bytes of the UTF-8 character that a byte begins; 0 within a character."""
    return np.where(lead < 0x80, 1, np.where(lead < 0xC0, 0, np.where(lead < 0xE0, 2, np.where(lead < 0xF0, 3, 4))))


def match_arcs(buf: np.ndarray, offs: np.ndarray, vocab: Vocabulary, hasher: Hasher) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Begin, end and id of every vocabulary piece in every unit; positions are those of buf."""
    hasher.load(buf)
    room = np.repeat(offs[1:], np.diff(offs)) - np.arange(len(buf))
    begins, ends, ids = [], [], []
    left = np.arange(len(buf))
    for n in range(1, max(vocab.tables, default=0) + 1):
        left = left[room[left] >= n]
        if not len(left):
            break
        if n not in vocab.tables:
            continue
        hashes, piece = vocab.tables[n]
        h = hasher.spans(left, left + n)
        at = np.searchsorted(hashes, h)
        at[at == len(hashes)] = 0
        ok = hashes[at] == h
        begins.append(left[ok])
        ends.append(left[ok] + n)
        ids.append(piece[at[ok]])
    if not begins:
        z = np.zeros(0, np.int64)
        return z, z, z
    return np.concatenate(begins), np.concatenate(ends), np.concatenate(ids)

