"""Parts of words between which no piece reaches are solved apart."""

import random

from scenecut import _tokenizer_assets
import sentencepiece

from scenecut.llm.spiece import Model


def test_parts_give_the_ids_of_the_library_and_are_solved_once():
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    model, library = Model(open(path, "rb").read()), sentencepiece.SentencePieceProcessor(model_file=path)
    pick = random.Random(5)
    texts = ["", " ", "a  b ", "\n", "x\ny z", "\n\n a", "é\nü  日本 \n", "x" * 200, "😀 a😀b"]
    texts += ["".join(pick.choice(" \nabethos.,;'()0é日😀") for _ in range(pick.randrange(80))) for _ in range(3000)]
    for text in texts:
        assert model.encode(text) == library.encode(text), text
        assert model.decode(model.encode(text)) == text
    solved, solve = [], model.solve
    model.solve = lambda part: solved.append(part) or solve(part)
    model.encode("qzyx qzyx日 qzyx日日 qzyx")
    assert solved.count("▁qzyx") == 1 and "▁qzyx日" not in solved
    small = Model(open(path, "rb").read(), most_cached=20)
    assert all(small.encode(x) == model.encode(x) for x in texts[:500]) and len(small.seen) + len(small.bare) <= 21
