"""A SentencePiece vocabulary as a table, and exact cuts of texts into pre-tokens.

Pieces and scores come from a model file whose path is a parameter; nothing is trained.  A text
is encoded as the path of highest total score through its pieces (a unigram lattice); characters that are
no piece cost less than any piece and are written as bytes.  The blank that marks a word's start
stands for a space, and one is put before every text that isn't empty, as the model does; a literal mark in a text is an
unknown character, so that decoding gives back every text.

Pre-tokens are cut where no piece crosses, so the best path of a text is the chain of those of
its pre-tokens.  Words, and runs of other characters, are cut apart; characters of words that pieces join to
others count as others.  If a piece crosses even so, the cuts fall at spaces only.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np

#: The place of the public vocabulary files; callers may pass another.
MODEL = "/opt/tokenizers/piece_bpe_32k.model"
PATTERN = r" *[^\W{0}]+| *(?:[^\w \n]|[{0}])+|\n| +"
COARSE = r" *[^ ]+| +"


class Pieces:
    def __init__(self, rows: list[tuple[str, int, float]], byte_ids: list[int], pattern: str) -> None:
        self.score = {p: s for p, _, s in rows}
        self.ids = {p: i for p, i, _ in rows}
        self.byte_ids, self.pattern = byte_ids, pattern
        self.longest = max(map(len, self.score))
        self.unknown = min(s for s in self.score.values() if s > -1e8) - 10.0
        #: Proper ends of pieces: a substring that is neither piece nor end can't be prolonged to the left.
        self.ends = {p[i:] for p in self.score for i in range(1, len(p))}
        known = {i: p.encode() for p, i, _ in rows} | {i: bytes([b]) for b, i in enumerate(byte_ids)}
        #: The bytes of each id; control pieces have none.
        self.text = [known.get(i, b"") for i in range(max(known) + 1)]
        self._sizes = np.array([len(x) for x in self.text], np.int64)
        self._starts = np.cumsum(self._sizes) - self._sizes
        self._flat = np.frombuffer(b"".join(self.text), np.uint8)

    def split(self, text: str) -> list[str]:
        return re.findall(self.pattern, " " + text) if text else []

    def decode(self, ids) -> str:
        return b"".join(map(self.text.__getitem__, ids))[1:].decode()

    def spell(self, raws: list[bytes], texts: list[str | None], most: int = 1 << 22) -> list[bool]:
        """Whether the ids of each text (32-bit integers) decode to it; ids are spelled together, about ``most`` bytes of text at a time."""
        out: list[bool] = []
        lo = 0
        while lo < len(raws):
            hi, size = lo, 0
            while hi < len(raws) and (hi == lo or size < most):
                size += len(texts[hi] or "")
                hi += 1
            ids = np.frombuffer(b"".join(raws[lo:hi]), np.int32)
            n = self._sizes[ids]
            ends = np.cumsum(n)
            spelled = self._flat[np.repeat(self._starts[ids] - ends + n, n) + np.arange(int(ends[-1]) if len(ends) else 0)].tobytes()
            cut = np.append(0, ends)[np.cumsum([0, *[len(r) // 4 for r in raws[lo:hi]]])].tolist()
            out += [spelled[a:b] == ((" " + t).encode() if t else b"") for a, b, t in zip(cut, cut[1:], texts[lo:hi], strict=False)]
            lo = hi
        return out

    def rows(self) -> list[tuple[str, int, float]]:
        return [(p, i, self.score[p]) for p, i in self.ids.items()]


@lru_cache(maxsize=4)
def load(path: str = MODEL) -> Pieces:
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    rows, byte_ids = [], {}
    for i in range(model.get_piece_size()):
        piece = model.id_to_piece(i)
        if model.is_byte(i):
            byte_ids[int(piece[3:5], 16)] = i
        elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
            rows.append((piece.replace("▁", " "), i, model.get_score(i)))
    if len(byte_ids) != 256:
        raise ValueError(f"{path} has no byte pieces: texts can't be restored")
    joined = {c for p, _, _ in rows if re.search(r"\w", p) and re.search(r"[^\w ]|_", p) for c in re.findall(r"\w", p)} | {"_"}
    pattern = PATTERN.format("".join(map(re.escape, sorted(joined))))
    whole = all(re.findall(pattern, p) == [p] for p, _, _ in rows)
    return Pieces(rows, [byte_ids[b] for b in range(256)], pattern if whole else COARSE)


def viterbi(token: str, pieces: Pieces) -> list[int]:
    """Reference for tests: the ids of one pre-token; of equal scores the path whose last piece is longest."""
    best: list[tuple[float, int, list[int]]] = [(0.0, 0, [])]
    for e in range(1, len(token) + 1):
        top = None
        for b in range(max(0, e - pieces.longest), e):
            part = token[b:e]
            s = pieces.score.get(part)
            if s is None and e - b > 1:
                continue
            s = pieces.unknown if s is None else s
            if top is None or best[b][0] + s > top[0]:
                top = (best[b][0] + s, b, [pieces.ids[part]] if part in pieces.ids else [pieces.byte_ids[x] for x in part.encode()])
        best.append(top)
    ids, e = [], len(token)
    while e:
        ids[:0] = best[e][2]
        e = best[e][1]
    return ids
