"""Token ids against the tokenizer itself, on texts made to part or join pieces in unusual places."""

import random

import pyarrow as pa
from tokenizers import Tokenizer

from digest_engine.llm.queries import tokenizer_path
from digest_engine.llm.token_ids import WordEncoder

PIECES = [*"abzABZ09.,;:!?'\"-_<>|()", *" \n\t\r\x01\x00", *"İıßÉéΣσςΩЖж中한각हिΐAǄẞﬁ", "ׁ", "שׁ", "́", "̇", "ͅ", "‍", " ", "　", "<|endoftext|>", "<|ENDOFTEXT|>", "it's", "'S ", " ", " ", " "]


def mismatches(encoder, tokenizer, texts):
    ids, lens = encoder(pa.array(texts), 2)
    at, wrong = 0, []
    for t, n in zip(texts, lens.tolist(), strict=True):
        if ids[at : at + n].tolist() != [*tokenizer.encode(t, add_special_tokens=False).ids, 2]:
            wrong.append(t)
        at += n
    return wrong


def test_random_strings_and_every_letter_before_punctuation():
    rng = random.Random(5)
    texts = ["".join(rng.choice(PIECES) for _ in range(rng.randrange(1, 25))) for _ in range(20_000)]
    texts += ["GENEL MERKEZİ.", "TÜRKİYE CUMHURİYETİ, ANKARA", "שׁ.", ""]
    texts += [f"a{chr(c)}. {chr(c)}," for c in (*range(0x80, 0x3000), *range(0xF900, 0x10000))]
    tokenizer = Tokenizer.from_file(tokenizer_path())
    encoder = WordEncoder(tokenizer_path())
    assert encoder.by_word and not mismatches(encoder, tokenizer, texts)


def test_a_tokenizer_of_another_kind_gets_whole_texts():
    path = tokenizer_path().replace("word_bpe_49k", "byte_bpe_50k")
    tokenizer, encoder = Tokenizer.from_file(path), WordEncoder(path)
    assert not encoder.by_word
    assert not mismatches(encoder, tokenizer, ["Two  words, and\nlines.", "", " İ. x", "a\tb"])
