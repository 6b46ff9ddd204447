"""The table of pieces keeps what a corpus brings, so the library meets a piece once."""

import pyarrow as pa
from trimclust import _tokenizer_assets

from trimclust.llm import tokens


def test_pieces_are_met_once(monkeypatch):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    monkeypatch.setattr(tokens, "_tables", {})
    texts = [" ".join(f"w{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}{chr(97 + i // 676 % 26)}{chr(97 + i // 17576)}" for i in range(a, a + 2000)) for a in range(0, 200_000, 2000)]
    missed, add = [], tokens.PieceTable.add
    monkeypatch.setattr(tokens.PieceTable, "add", lambda self, keys, x: missed.append(len(x)) or add(self, keys, x))
    first = [ids.tolist() for _, _, ids, _ in tokens.encode_column(pa.array(texts), path)]
    n = sum(missed)
    again = [ids.tolist() for _, _, ids, _ in tokens.encode_column(pa.array(texts), path)]
    assert n >= 200_000 and sum(missed) == n and first == again
