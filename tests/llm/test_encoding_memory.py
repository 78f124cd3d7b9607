"""Words that the encoder remembers between batches."""

import sys

from condchain.llm.encoding import Encoder, vocabulary


def test_words_met_again_stay_and_others_make_room():
    sys.__dict__.pop("_condchain_words", None)
    path = vocabulary("byte_bpe_50k.json")
    encode = Encoder(path, most_words=120)
    texts = [" ".join(["again", *(f"w{k}x{i}" for i in range(30))]) for k in range(12)] + ["", None, "again  and\nagain"]
    got = [ids.tolist() for text in texts for ids in encode([text])]
    want = [[*encode.tokenizer.encode(t or "", add_special_tokens=False).ids, 2] for t in texts]
    assert got == want
    assert "again" in encode.known and not any(w.strip().startswith("w") for w in encode.known)
    assert len(encode.known) + len(encode.latest) <= 120
    sys.__dict__.pop("_condchain_words", None)


def test_words_that_differ_in_space_and_case_are_one():
    sys.__dict__.pop("_condchain_words", None)
    path = vocabulary("word_bpe_49k.json")
    encode = Encoder(path)
    texts = [
        "Ganz ganz\nGANZ\u3000ganz", "H\u0331 h\u0331 \u1e96 T\u0308 \u212a K k \u0130 I\u0307", "\u03a3\u0391\u03a3 \u03a3, \u00c4\u00d6 \u00e4\u00f6", "a\x1cB\x1fc \x85d\xa0E",
        "<|ENDOFTEXT|> x", "<|endoftext|> X", "y<|StartOfText|>", "it'S IT'S don'T |A|b | ", " \n", "", None, "\u0301a \u0301", "A\u0301 E\u0301",
    ]
    assert [ids.tolist() for ids in encode(texts)] == [[*encode.tokenizer.encode(t or "", add_special_tokens=False).ids, 2] for t in texts]
    assert sum(w.strip().lower() == "ganz" for w in (*encode.known, *encode.latest)) == 1
    assert Encoder(vocabulary("byte_bpe_50k.json")).bare is False
    sys.__dict__.pop("_condchain_words", None)
