"""Plain-Python versions that several tests compare with."""

import hashlib

from reachlab import _tokenizer_assets

from reachlab.llm import pii
from reachlab.llm.queries import PII_KEY


def luhn(number):
    digits = [int(c) for c in number][::-1]
    return sum(x if k % 2 == 0 else (2 * x - 9 * (x > 4)) for k, x in enumerate(digits)) % 10 == 0


def plain_card(number, key=PII_KEY.value):
    """The pseudonym of a card number without separators."""
    cells = [int(c) for c in number[:-1]]
    one, two = cells[: len(cells) // 2], cells[len(cells) // 2 :]
    for k in range(pii.ROUNDS):
        own, other = (one, two) if k % 2 == 0 else (two, one)
        seen = ",".join(map(str, other))
        own[:] = [(v + int(hashlib.sha256(f"{key}|card|{k}:{n}|{seen}".encode()).hexdigest()[:14], 16) % 10) % 10 for n, v in enumerate(own)]
    body = "".join(map(str, one + two))
    return next(body + c for c in "0123456789" if luhn(body + c))


def tokens_of(text):
    from tokenizers import Tokenizer

    return [*Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")).encode(text, add_special_tokens=False).ids, 2]
