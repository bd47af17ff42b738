"""The cheaper expressions find the same words."""

import random

from seqlattice.llm import langid


def test_words_are_those_of_the_full_expression(monkeypatch):
    rng = random.Random(5)
    odd = "abzAZ019_ -'\n²¼ªßé÷́ः⃝Ⅷ١Ж一〇\U0001d400ﬃ’"
    for _ in range(3000):
        text = "".join(rng.choice(odd[: rng.choice((8, 13, 20, len(odd)))]) for _ in range(rng.randrange(30)))
        assert langid.words_in(text) == langid.WORD.findall(text)
    for c in range(0x110000):
        if not 0xD800 <= c < 0xE000:
            assert langid.words_in(f"a{chr(c)}b") == langid.WORD.findall(f"a{chr(c)}b")


def test_common_texts_do_not_take_the_full_expression(monkeypatch):
    monkeypatch.setattr(langid, "WORD", None)
    assert langid.words_in("it's plain") == ["it", "s", "plain"] and langid.words_in("über 9 ’café") == ["über", "café"]
