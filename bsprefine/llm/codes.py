"""Token ids from local vocabulary files.

``WordCodes`` holds the bytes of the ids of words already seen. It is exact for vocabularies whose pre-tokenizer drops
white space, so that a text's ids are those of its space-separated parts one after another; each new part is encoded
by the tokenizers library itself.
"""

from __future__ import annotations

import base64
import functools
import re

import numpy as np

from .common import enter, remember


#: Letters, then ASCII signs other than an apostrophe: two separate matches of the pre-tokenizer, each a word of its own to the vocabulary.
_LETTERS_AND_SIGNS = re.compile(r"([^\W\d_]+)([!-&(-/:-@\[-`{-~]+)")


#: A stop or comma between a letter and a blank: a match of its own, so that a space before it changes no id. Other
#: letters than these may end in a mark once they are normalised, and the mark is one match with the sign.
_LONE_SIGN = re.compile(r"[,.](?<=[A-Za-zÀ-ÖØ-öø-ÿ][,.])(?=[ \n])")


def _parts(text: str, marks: tuple[str, ...]) -> list[str]:
    """The text's parts between spaces, in lower case where the vocabulary's normalisation does no more than that and
    no special token could come out of it."""
    if not any(mark in text for mark in marks):
        try:
            text.encode("latin-1")
            text = text.lower()
        except UnicodeEncodeError:
            pass
    return _LONE_SIGN.sub(r" \g<0>", text).replace("\n", " ").split(" ")


def _plain(word: str) -> bool:
    """Letters only, none of which normalisation changes but for its case."""
    return word.isalpha() and max(word) < "\u0130"


class WordCodes:
    """Part of a text -> its ids as little-endian unsigned 32-bit bytes. Holds ``most`` parts in two halves: when the
    newer is full, it becomes the older, and the older one's parts are forgotten, but for those that came again."""

    #: Longer parts are forgotten soon.
    LONGEST = 256
    #: Texts whose new parts are learned together, and words given to the library at once.
    TEXTS, WORDS = 64, 2000

    def __init__(self, path: str, most: int = 1_000_000):
        from tokenizers import Tokenizer

        self.codes, self.older = {"": b""}, {}
        self.tokenizer = Tokenizer.from_file(path)
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        if any(" " in x or "\n" in x for x in added):
            raise ValueError("a special token with white space inside")
        #: How special tokens begin; the library finds them in any place of a text.
        self.marks = tuple({x[:2] for x in added})
        self.most = most
        self.size = self.tokenizer.get_vocab_size()
        self.ends = np.zeros(self.size, bool)
        for token, k in self.tokenizer.get_vocab().items():
            self.ends[k] = token.endswith("</w>")

        self.plain = self._for_plain_words()

    def _for_plain_words(self):
        """The same merges without the normalisation and matching that words of lower-case letters don't need."""
        import json

        from tokenizers import Tokenizer, pre_tokenizers

        own = json.loads(self.tokenizer.to_str())
        steps = [x["type"] for x in (own["pre_tokenizer"] or {}).get("pretokenizers", [])]
        if steps != ["Split", "ByteLevel"] or not self.ends.any():
            return self.tokenizer
        plain = Tokenizer(self.tokenizer.model)
        plain.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        return plain

    def _encode(self, part: str) -> bytes:
        return np.array(self.tokenizer.encode(part, add_special_tokens=False).ids, "<u4").tobytes()

    def learn(self, parts) -> None:
        """Words of letters go to the library many at a time; a token that ends a word tells where each ends."""
        codes = self.codes
        cased: dict[str, str] = {}
        split: dict[str, tuple[str, str]] = {}
        for part in parts:
            if _plain(part):
                cased[part] = part.lower()
            elif (m := _LETTERS_AND_SIGNS.fullmatch(part)) and _plain(m[1]):
                split[part] = word, signs = m[1], m[2]
                if word not in codes:
                    cased[word] = word.lower()
                if signs not in codes:
                    codes[signs] = self._encode(signs)
            else:
                codes[part] = self._encode(part)
        new = [w for w in dict.fromkeys(cased.values()) if w not in codes]
        for at in range(0, len(new), self.WORDS):
            words = new[at : at + self.WORDS]
            few = [" ".join(words[k : k + 200]) for k in range(0, len(words), 200)]
            ids = np.array([k for x in self.plain.encode_batch_fast(few, add_special_tokens=False) for k in x.ids], "<u4")
            cuts = np.flatnonzero(self.ends[ids]) + 1
            if len(cuts) != len(words):  # not a vocabulary with word ends
                codes.update((w, self._encode(w)) for w in words)
                continue
            raw, first = ids.tobytes(), 0
            for word, cut in zip(words, (cuts * 4).tolist()):
                codes[word] = raw[first:cut]
                first = cut
        codes.update((part, codes[word]) for part, word in cased.items())
        codes.update((part, codes[word] + codes[signs]) for part, (word, signs) in split.items())

    def encode_many(self, texts):
        """The ids of each text, as bytes."""
        texts = list(texts)
        for at in range(0, len(texts), self.TEXTS):
            split = [_parts(text, self.marks) for text in texts[at : at + self.TEXTS]]
            if len(self.codes) > self.most // 2:
                self.codes, self.older = {"": b""}, self.codes
            codes, older = self.codes, self.older
            new = []
            for word in set().union(*split):
                if word not in codes:
                    if word in older:
                        codes[word] = older[word]
                    else:
                        new.append(word)
            self.learn(new)
            for parts in split:
                yield b"".join(map(codes.__getitem__, parts))
            for part in new:
                if len(part) > self.LONGEST:
                    del codes[part]


@functools.lru_cache(maxsize=2)
def _word_codes(path: str) -> WordCodes:
    return WordCodes(path)


remember("codes", _word_codes.cache_clear)


def word_codes(path: str) -> WordCodes:
    """One per Python worker, kept until a task of another kind comes."""
    enter("codes")
    return _word_codes(path)


@functools.lru_cache(maxsize=2)
def byte_codes(path: str, pattern: str):
    """A tiktoken encoding of a local rank file, without special tokens."""
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


#: A place between a character that isn't white space and one that is: no match of the pre-tokenizer's pattern spans
#: it, and no look-ahead of a match before it sees beyond it.
_SAFE = re.compile(r"(?<=\S)(?=\s)")


def safe_parts(text: str, about: int):
    """The text in parts of at least ``about`` characters (but the last), cut at safe places only."""
    at = 0
    while len(text) - at > about:
        cut = _SAFE.search(text, at + about)
        if cut is None:
            break
        yield text[at : cut.start()]
        at = cut.start()
    yield text[at:]
