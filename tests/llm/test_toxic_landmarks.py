"""Rare insults and insults with letters in between are seen."""

import random

import pytest

from tidelake.llm import string_kernel_toxicity as sk

LETTERS = "abcdefghijklmnopqrstuvwxyz"


def word(r, n):
    return "".join(r.choice(LETTERS) for _ in range(n))


@pytest.mark.parametrize("rows", [1000, 400])
def test_rare_insults_have_landmarks(rows):
    r = random.Random(5)
    plain = [word(r, r.randint(3, 9)) for _ in range(600)]
    insults = [word(r, r.randint(4, 9)) for _ in range(40)]
    say = lambda *w: " ".join(r.sample(plain, 12) + list(w) + r.sample(plain, 12))
    each = 16 * rows // 1000 if rows == 1000 else 8  # 1.6 and 2 % of the toxic texts
    clean = 1000
    toxic = [say(x) for x in insults for _ in range(each)]
    toxic += [say("blockhead") for _ in range(rows - len(toxic))]
    model = sk.fit([(t, 1) for t in toxic] + [(say(), 0) for _ in range(clean)])
    values = sk.UnitValues(model.landmarks)
    assert len(model.landmarks) > 24
    assert (sk.scores([say(x) for x in insults], model, values) > 0.7).mean() > 0.95
    assert (sk.scores([say() for _ in range(300)], model, values) < 0.5).mean() > 0.98


def test_copies_are_no_evidence():
    r = random.Random(6)
    plain = [word(r, 6) for _ in range(300)]
    copied = " ".join(word(r, 7) for _ in range(40))
    toxic = [copied + f" {r.choice(plain)}" for _ in range(40)] + [" ".join(r.sample(plain, 20)) + " blockhead" for _ in range(40)]
    marks = sk.choose_landmarks(toxic, [" ".join(r.sample(plain, 20)) for _ in range(200)])
    assert len(marks) == 1 and marks[0].strip() in "blockhead"


def test_three_letter_words_can_be_landmarks():
    r = random.Random(7)
    plain = [word(r, 6) for _ in range(100)]
    assert " xqz" in sk.choose_landmarks([" ".join(r.sample(plain, 9)) + " xqz" for _ in range(40)], [" ".join(r.sample(plain, 9)) for _ in range(40)])


@pytest.mark.parametrize("insult", ["scum", "idiot", "moron", "trash", "clown", "loser", "stupid", "pathetic", "worthless"])
def test_inserted_letters_are_seen(insult):
    r = random.Random(8)
    plain = ["lorem", "ipsum", "dolor", "amet", "tempor", "magna", "aliqua", "veniam", "nostrud"]
    say = lambda *w: " ".join(r.sample(plain, 5) + list(w) + r.sample(plain, 5))
    model = sk.fit([(say(insult), 1) for _ in range(60)] + [(say(), 0) for _ in range(60)])
    n = len(insult)
    one = [insult[:i] + "x" + insult[i:] for i in range(1, n)]
    two = [insult[:i] + "x" + insult[i:j] + "q" + insult[j:] for i in range(1, n) for j in range(i, n)]
    texts = [say(w) for w in [*one, *two, "x".join(insult), "-".join(insult)]]
    assert sk.scores(texts, model, sk.UnitValues(model.landmarks)).min() > 0.7
    assert sk.scores([say(), say(insult[:2]), say("xqzj"), say("record")], model, sk.UnitValues(model.landmarks)).max() < 0.3


def test_shared_against_brute_force():
    import itertools

    def brute(s, t):
        own = [(c, sk.DECAY ** (c[2] - c[0])) for c in itertools.combinations(range(len(t)), 3)]
        held = {"".join(x) for x in itertools.combinations(s, 3)}
        return sum(w for c, w in own if "".join(t[i] for i in c) in held) / sum(w for _, w in own)

    left, right = [" idiot", "banana", " ixdiqot", "abc"], [" idiot", "ananas", "cab", "scum"]
    for a in left:
        for b in right:
            assert abs(float(sk.shared(sk._codes([a], 9), sk._codes([b], 8))[0]) - brute(a, b)) < 1e-5
