"""Parts of words that are known aren't merged again, a word is looked up once for all texts at hand, and ids stay the whole tokenizer's."""

import random

import numpy as np
from howprov.llm import packing


def test_a_known_part_is_not_merged_again():
    words, merged = packing.WordIds(packing._tokenizer_path(packing.TOKENIZER)), []
    merge = words.merge
    words.merge = lambda texts, **how: merged.extend(texts[0].split(" ")) or merge(texts, **how)
    for new in ([b"Enschheit,"], [b"enschheit;", b"therat"], [b"enschheit's", b"therat,therat"]):
        words.learn(new)
    assert sorted(merged) == sorted(["enschheit", ",", ";", "therat", "'s"])


def test_ids_are_the_tokenizers_once_no_more_is_kept(monkeypatch):
    from tokenizers import Tokenizer

    monkeypatch.setattr(packing, "CACHED", 5)
    path = packing._tokenizer_path(packing.TOKENIZER)
    whole, words, rng = Tokenizer.from_file(path), packing.WordIds(path), random.Random(3)
    signs = "abcdexyzABÀÖßéü019.,;'-#%\"~¡×÷ÿ中½"
    for _ in range(6):
        texts = ["".join(rng.choice(signs) for _ in range(rng.randint(1, 9))) for _ in range(200)]
        new = sorted({x.encode() for x in texts}.difference(words))
        words.learn(new)
        for t in texts:
            assert np.frombuffer(words[t.encode()], f"<u{words.width}").tolist() == whole.encode(t, add_special_tokens=False).ids, t


def test_a_repeated_word_is_looked_up_once(monkeypatch):
    many, looked = packing.document_ids(packing._tokenizer_path(packing.TOKENIZER)), []
    missing = packing.Known.__missing__
    monkeypatch.setattr(packing, "CACHED", 0)
    monkeypatch.setattr(packing.Known, "__missing__", lambda self, key: looked.append(key) or missing(self, key))
    one, *rest = many([b"osgamentezvq"] + [b" osgamentezvq" * 500] * 20)
    assert all(r == one[:-2] * 500 + one[-2:] for r in rest)
    assert len(looked) <= 4  # its parts, whatever the number of its places


def test_ids_are_the_tokenizers_wherever_texts_are_cut_apart(spark, monkeypatch):
    from tokenizers import Tokenizer

    for name, value in (("CACHED", 40), ("TOGETHER", 300), ("MERGED", 9), ("WHOLE", 3)):
        monkeypatch.setattr(packing, name, value)
    whole, rng = Tokenizer.from_file(packing._tokenizer_path(packing.TOKENIZER)), random.Random(5)
    signs, gaps = "abcdeABÀÖßéü019.,'-中", [" ", "\n", "\t", "\r\n", "\x0b", "\x0c", "  ", "\x1c", "\x85", "\xa0", "\u3000"]
    word = lambda: "".join(rng.choice(signs) for _ in range(rng.randint(1, 5)))
    texts = [None, "", " ", "\n\t ", " x", "x ", "\x00", "long " * 200] + ["".join(word() + rng.choice(gaps) for _ in range(rng.randint(0, 60))) for _ in range(300)] + [""] * 20 + [None]
    rows = packing.tokenised(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1), packing.TOKENIZER).collect()
    assert [r["doc_id"] for r in rows] == list(range(len(texts)))
    for text, r in zip(texts, rows, strict=True):
        ids = np.frombuffer(r["ids"], "<u2").tolist()
        assert ids == [*whole.encode(text or "", add_special_tokens=False).ids, packing.END_ID] and r["doc_tokens"] == len(ids), text
