"""Token ids by the tokenizers library, shared by the binary output and by packing."""

from __future__ import annotations

import ctypes
import gc
import json
import re
import string
import sys
import types

import numpy as np
import pyarrow as pa

#: Texts of about so many characters go through the encoder together, so a piece they share is looked up once.
CALL_CHARS = 1 << 20
#: Encoded words that a worker remembers at most.
CACHE_WORDS = 600_000
END_ID = 0
SPACES = np.isin(np.arange(256), [*range(9, 14), 32])
#: White space beyond ASCII.
WIDE = tuple(c for c in map(chr, range(128, 0x3001)) if c.isspace())


def tokenizer_file() -> str:
    """The default vocabulary; a parameter everywhere."""
    from revnear import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def worker_store() -> types.ModuleType:
    """A place that lives as long as the Python worker, so tokenizers are loaded once for many tasks."""
    return sys.modules.setdefault("_revnear_worker", types.ModuleType("_revnear_worker"))


def give_back() -> None:
    """Return to the machine what earlier tasks of this Python worker have freed; allocators keep it otherwise."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


#: Rows of a batch whose texts are Python strings at once.
ROWS = 1024


def in_slices(batches, rows: int = ROWS):
    for batch in batches:
        for start in range(0, batch.num_rows, rows):
            yield batch.slice(start, rows)


def cuts_like_byte_level(description: str) -> bool:
    """Whether pieces between white space can be encoded apart: plain byte-level cutting, no prefix, no normaliser."""
    of = json.loads(description)
    cut = of.get("pre_tokenizer") or {}
    return cut.get("type") == "ByteLevel" and cut.get("use_regex", True) and not cut.get("add_prefix_space") and not of.get("normalizer")


def starts(data: np.ndarray, texts: np.ndarray) -> np.ndarray:
    """Where the pieces ` ?\\S+|\\s+(?!\\S)|\\s` of UTF-8 texts without other than ASCII white space begin.

    A run of white space before a word is cut before its last character, which the word takes if it is a space.
    """
    white = SPACES[data]
    begins = np.zeros(len(data) + 1, bool)
    begins[texts] = True
    begins[-1] = True
    after, space = white[:-1], data[:-1] == 32
    cut = begins[:-1].copy()
    cut[1:] |= np.where(white[1:], ~after, after & ~space)
    cut[:-1] |= after & ~white[1:] & ~begins[1:-1]
    return np.flatnonzero(cut)


def encoder(path: str, remember: int = CACHE_WORDS):
    """texts -> for each its ids as little-endian unsigned 32-bit integers, end id included.

    A byte-level vocabulary's own pattern cuts a text into pieces that don't depend on what stands before them: a run of other
    characters than white space with the space before it, or white space. Each distinct piece is encoded once, many in
    one call with line feeds between them, and the ids are put together. A piece of letters and then marks is two
    tokens' worth at least, so only its letters are encoded. Texts that spell a special token or hold characters that
    Python and the pattern take for different white space are encoded whole, and so are all texts where the file names a
    normaliser or another way to cut.
    """
    store = worker_store()
    if getattr(store, "path", None) != path:
        from tokenizers import Tokenizer

        store.path, store.tokenizer, store.young, store.old = path, Tokenizer.from_file(path), {}, {}
        store.special = [x.content for x in store.tokenizer.get_added_tokens_decoder().values()]
        store.cuts = cuts_like_byte_level(store.tokenizer.to_str())
    tokenizer, odd = store.tokenizer, (*store.special, "\x1c", "\x1d", "\x1e", "\x1f")
    pieces = re.compile(r" ?\S+|\s+(?!\S)|\s").findall
    end = np.array([END_ID], "<u4").tobytes()
    feed = tokenizer.encode("\n", add_special_tokens=False).ids

    def one(text: str) -> bytes:
        return np.array(tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def joined(words: list[str], known: dict) -> None:
        """Encode words without white space but a leading space, in one call."""
        ids = np.array(tokenizer.encode_batch_fast(["\n".join(words)], add_special_tokens=False)[0].ids, "<u4")
        cuts = np.flatnonzero(ids == feed[0])
        if len(cuts) == len(words) - 1:
            raw, at = ids.tobytes(), [-4, *(4 * cuts).tolist(), 4 * len(ids)]
            known.update((w, raw[at[i] + 4 : at[i + 1]]) for i, w in enumerate(words))

    def learn(words: set[str], known: dict) -> None:
        split, need = [], []
        for w in words:
            stem = w.rstrip(string.punctuation)
            if len(stem) < len(w) and stem.lstrip(" ").isalpha():
                tail = w[len(stem) :]
                split.append((w, stem, tail))
                need += [x for x in (stem, tail) if x not in known]
            else:
                need.append(w)
        need = list(dict.fromkeys(need))
        plain = [w for w in need if not w.isspace()] if len(feed) == 1 else []
        for k in range(0, len(plain), 512):
            joined(plain[k : k + 512], known)
        known.update((w, one(w)) for w in need if w not in known)
        known.update((w, known[stem] + known[tail]) for w, stem, tail in split)

    def spelled(words: list[str]) -> list[bytes]:
        """The ids of each of some distinct pieces."""
        if len(store.young) > remember:  # what isn't met again while the next generation fills is forgotten
            store.young, store.old = {}, store.young
        young, old = store.young, store.old
        got = list(map(young.get, words))
        new = [i for i, ids in enumerate(got) if ids is None]
        if new:
            again = {words[i]: old[words[i]] for i in new if words[i] in old}
            young.update(again)
            learn({words[i] for i in new if words[i] not in again}, young)
            for i in new:
                got[i] = young[words[i]]
        return got

    def together(texts: list[str]) -> list[bytes]:
        """Texts whose only white space is ASCII, each of them not empty."""
        raw = [t.encode() for t in texts]
        edges = np.cumsum([0, *map(len, raw)])
        data = np.frombuffer(b"".join(raw), np.uint8)
        at = starts(data, edges[:-1])
        # offsets of 32 bits would overflow on a text of 2 GB
        big = len(data) > 2**31 - 1
        cuts = np.r_[at, len(data)].astype("<i8" if big else "<i4")
        of = pa.Array.from_buffers(pa.large_string() if big else pa.string(), len(at), [None, pa.py_buffer(cuts), pa.py_buffer(data)]).dictionary_encode()
        ids, which = spelled(of.dictionary.to_numpy(zero_copy_only=False).tolist()), of.indices.to_numpy()
        size = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
        flat, first = np.frombuffer(b"".join(ids), "<u4"), np.cumsum(size) - size
        n = size[which]
        ends = np.r_[0, np.cumsum(n)]
        out = flat[np.arange(ends[-1]) + np.repeat(first[which] - ends[:-1], n)].tobytes()
        own = (4 * ends[np.searchsorted(at, edges)]).tolist()
        return [out[a:b] for a, b in zip(own, own[1:])]

    def encode(texts: list[str | None]) -> list[bytes]:
        out, plain = [end] * len(texts), []
        for i, t in enumerate(texts):
            if not t:
                continue
            if not store.cuts or any(x in t for x in odd):
                out[i] = one(t) + end
            elif t.isascii() or not any(x in t for x in WIDE):
                plain.append(i)
            else:
                cut = pieces(t)
                words = list(dict.fromkeys(cut))
                out[i] = b"".join(map(dict(zip(words, spelled(words))).__getitem__, cut)) + end
        if plain:
            for i, ids in zip(plain, together([texts[i] for i in plain])):
                out[i] = ids + end
        return out

    return encode


def groups(texts: list, most: int = CALL_CHARS):
    """Slices of texts of about so many characters together."""
    start = size = 0
    for i, t in enumerate(texts):
        size += len(t) if isinstance(t, str) else 0
        if size >= most:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)
