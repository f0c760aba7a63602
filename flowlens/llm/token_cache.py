"""Token ids and counts as the tokenizer's own library gives them, by a faster merger where it provably gives the same.

Offline proofs, made once on the driver and sent to the workers: that ids are in the order of the file's merges, so that they serve as ranks; that
there is no normaliser and the pre-tokenizer is the plain byte-level one; which vocabulary strings encode alone as exactly their own one token; and
at which characters our split of a text into pre-tokens might differ from the library's. Texts that hold such a character, and files
for which a proof fails, are left to the library itself.
"""

from __future__ import annotations

import json
import os
import pickle
import re
import subprocess
import sys
import unicodedata
from dataclasses import dataclass, field

import numpy as np

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Counts of pre-tokens that a worker keeps at most; beyond that it starts anew.
MEMO = 1 << 18
_LOADED: dict[str, Tokens] = {}
_PROVEN: dict[str, Proof] = {}


def _byte_alphabet() -> dict[str, int]:
    """The byte-level alphabet: printable bytes stand for themselves, the others for code points from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


def _ranks(spec: dict) -> dict[bytes, int] | None:
    """Byte strings by rank, if ids provably are ranks: each merge makes the next id after the single bytes."""
    model, pre = spec["model"], spec.get("pre_tokenizer") or {}
    if model.get("type") != "BPE" or spec.get("normalizer") or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or not pre.get("use_regex", True) or model.get("dropout"):
        return None
    if any(t.get("lstrip") or t.get("rstrip") or t.get("single_word") or not t.get("special") for t in spec.get("added_tokens", [])):
        return None
    vocab, alpha = model["vocab"], _byte_alphabet()
    special = {t["content"] for t in spec.get("added_tokens", [])}
    made = [m.replace(" ", "", 1) if isinstance(m, str) else m[0] + m[1] for m in model["merges"]]
    ids = [vocab.get(m, -1) for m in made]
    if ids != list(range(256, 256 + len(ids))) or any(c not in alpha for t in vocab if t not in special for c in t):
        return None
    return {bytes(alpha[c] for c in t): i for t, i in vocab.items() if t not in special}


@dataclass(frozen=True)
class Proof:
    """What was proven of a tokenizer file: strings that are one token alone; and the ranges of code points that are left to the library. With the ranks
    and special strings, so that workers needn't read the file."""

    whole: frozenset[str] = field(default=frozenset(), repr=False)
    odd: tuple[tuple[int, int], ...] = field(default=(), repr=False)
    ranks: dict[bytes, int] = field(default_factory=dict, repr=False)
    special: dict[str, int] = field(default_factory=dict, repr=False)


def _library(path: str):
    """texts -> ids of each, by the file's own library: sentencepiece for .model, else tokenizers."""
    if path.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        return lambda texts: [model.encode(t) for t in texts]
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    tok.no_truncation()
    tok.no_padding()
    return lambda texts: [e.ids for e in tok.encode_batch(texts, add_special_tokens=False)]


def _spec(path: str) -> dict:
    if path.endswith(".model"):
        return {"model": {}}
    with open(path, encoding="utf-8") as f:
        return json.load(f)


class _Merger:
    """Splits by the public pattern and merges by ranks."""

    def __init__(self, ranks: dict[bytes, int]):
        from flowlens import _tokenizer_assets
        import regex
        import tiktoken

        self.split = regex.compile(_tokenizer_assets.PATTERN).findall
        self.encode = tiktoken.Encoding("bytes", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.piece = self.encode._core_bpe.encode_single_piece

    def ids(self, text: str) -> list[int]:
        return self.encode.encode_ordinary(text)

    def by_pieces(self, text: str) -> list[int]:
        return [i for p in self.split(text) for i in self.piece(p.encode())]


def prove(path: str) -> Proof | None:
    """The proof for a file, once a process; None if the library must do all the work.

    A character's class decides how texts are split around it, so each assigned character is tried after a letter, a digit and a sign and before a space,
    through our split and through the library. Characters that aren't assigned, private ones and those that differ are `odd`. The work is done in a
    process of its own, so that the driver doesn't keep the libraries' memory.
    """
    if path not in _PROVEN:
        root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
        env = os.environ | {"PYTHONPATH": os.pathsep.join(x for x in (root, os.environ.get("PYTHONPATH")) if x)}
        code = "import pickle, sys; from flowlens.llm.token_cache import _prove; sys.stdout.buffer.write(pickle.dumps(_prove(sys.argv[1])))"
        _PROVEN[path] = pickle.loads(subprocess.run([sys.executable, "-c", code, path], env=env, check=True, stdout=subprocess.PIPE).stdout)
    return _PROVEN[path]


def _prove(path: str) -> Proof | None:
    spec = _spec(path)
    ranks = _ranks(spec) if spec["model"] else None
    if ranks is None:
        return None
    library, merger = _library(path), _Merger(ranks)
    known = [c for c in range(0x110000) if unicodedata.category(chr(c)) not in ("Cn", "Co", "Cs")]
    trial = lambda cs: "".join(f"a{chr(c)}1{chr(c)}!{chr(c)} " for c in cs)
    same = lambda t, ids: ids == merger.ids(t) == merger.by_pieces(t)
    parts = [known[k : k + 256] for k in range(0, len(known), 256)]
    fine = set()
    texts = [trial(p) for p in parts]
    for p, t, ids in zip(parts, texts, library(texts), strict=True):
        if same(t, ids):
            fine.update(p)
        else:
            one = [trial([c]) for c in p]
            fine.update(c for c, t, ids in zip(p, one, library(one), strict=True) if same(t, ids))
    odd, begin = [], None
    for c in range(0x110001):
        out = c < 0x110000 and c not in fine
        if out and begin is None:
            begin = c
        elif not out and begin is not None:
            odd.append((begin, c))
            begin = None
    special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
    texts = {i: t.decode("utf-8", "replace") for t, i in ranks.items()}
    whole = frozenset(t for (i, t), ids in zip(texts.items(), library(list(texts.values())), strict=True) if ids == [i] and t not in special)
    return Proof(whole, tuple(odd), ranks, special)


class Tokens:
    """Ids and counts of texts under one tokenizer file, without added begin or end, special strings as the library's default has them."""

    def __init__(self, path: str, proof: Proof | None):
        self.special = proof.special if proof is not None else {}
        self.path, self.proof, self.memo, self.merger, self._lib = path, proof, {}, None, None
        if proof is not None:
            self.merger, odd = _Merger(proof.ranks), bytearray(0x110000)
            for a, b in proof.odd:
                odd[a:b] = b"\1" * (b - a)
            self.odd = bytes(odd)
        self.split = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None

    @classmethod
    def of(cls, path: str, proof: Proof | None) -> Tokens:
        if path not in _LOADED:
            _LOADED[path] = cls(path, proof)
        return _LOADED[path]

    def _by_library(self, text: str) -> list[int]:
        if self._lib is None:
            self._lib = _library(self.path)
        return self._lib([text])[0]

    def _own(self, text: str) -> bool:
        """Whether our split and merges are proven for all characters of the text."""
        return self.merger is not None and not any(self.odd[ord(c)] for c in set(text))

    def _parts(self, text: str) -> list[str]:
        """The text cut around special strings, where our own way is taken."""
        return [p for p in self.split.split(text) if p] if self.split and any(s in text for s in self.special) else [text]

    def ids(self, text: str | None) -> bytes:
        """Little-endian unsigned 32-bit ids of a text; none for null."""
        if not text:
            return b""
        if not self._own(text):
            return np.array(self._by_library(text), "<u4").tobytes()
        return np.array([i for p in self._parts(text) for i in ([self.special[p]] if p in self.special else self.merger.ids(p))], "<u4").tobytes()

    def counted(self, text: str | None) -> tuple[int, int, int]:
        """The number of ids, of pre-tokens, and of pre-tokens that are whole tokens. Those count one at once; the rest is merged."""
        if not text:
            return 0, 0, 0
        if not self._own(text):
            return len(self._by_library(text)), 0, 0
        n = pieces = hits = 0
        whole, memo, piece = self.proof.whole, self.memo, self.merger.piece
        for part in self._parts(text):
            if part in self.special:
                n += 1
                continue
            pre = self.merger.split(part)
            rest = [p for p in pre if p not in whole]
            pieces += len(pre)
            hits += len(pre) - len(rest)
            n += len(pre) - len(rest)
            for p in rest:
                k = memo.get(p)
                if k is None:
                    k = len(piece(p.encode()))
                    if len(memo) >= MEMO:
                        memo.clear()
                    if len(p) <= 64:
                        memo[p] = k
                n += k
        return n, pieces, hits

    def count(self, text: str | None) -> int:
        return self.counted(text)[0]


def default_path() -> str:
    from flowlens import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")
