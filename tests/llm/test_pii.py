"""Personal data: patterns and chain field against brute force, long lines, whole-line decoding."""

import itertools
import random
import re
import time

import numpy as np
import pytest

from trajsyn.llm import pii

CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


@pytest.fixture(scope="module")
def field():
    return pii.train()


def _luhn(digits):
    twice = [int(c) for c in digits]
    for i in range(len(twice) - 2, -1, -2):
        twice[i] = sum(map(int, str(2 * twice[i])))
    return sum(twice) % 10 == 0


def test_cards_and_phones_equal_plain_regular_expressions():
    rng = random.Random(11)
    texts = ["".join(rng.choice("0123456789  -+().x") for _ in range(rng.randint(0, 60))) for _ in range(6000)]
    texts += ["4111 1111 1111 1111", "pay 4111-1111-1111-1112 or 4111111111111111.", "+1 (826) 555-4081 190.137.223.204", "+49 30 1234567", "+1234"]
    for t in texts:
        want = [(m.start(), m.end(), "card") for m in CARD.finditer(t) if 14 <= len(d := re.sub("[^0-9]", "", m.group())) <= 19 and _luhn(d)]
        want += [(m.start(), m.end(), "phone") for m in PHONE.finditer(t) if 10 <= sum(c.isdigit() for c in m.group()) <= 15]
        assert sorted(want) == sorted(s for s in pii.base_spans(t) if s[2] in ("card", "phone"))


def _small_field(n_shapes=3, seed=0):
    rng = np.random.default_rng(seed)
    f = pii.ChainField([f"s{i}" for i in range(n_shapes)])
    f.emit = rng.normal(size=f.emit.shape)
    f.trans = np.where(f.allowed, rng.normal(size=f.trans.shape), f.trans)
    return f, rng


def _score(f, ids, y):
    e = f.scores(ids)[0]
    return f.first[y[0]] + sum(e[t, b] for t, b in enumerate(y)) + sum(f.trans[a, b] for a, b in zip(y, y[1:]))


def test_viterbi_equals_enumeration():
    f, rng = _small_field()
    for n in (1, 2, 3, 4):
        seqs = [[(0, 1, f"s{rng.integers(4)}") for _ in range(n)] for _ in range(3)] + [[(0, 1, "s1")]]
        for s, got in zip(seqs, f.decode(seqs)):
            ids, _ = f.batch([s])
            best = max(itertools.product(range(len(pii.LABELS)), repeat=len(s)), key=lambda y: _score(f, ids, y))
            assert tuple(got) == best


def test_gradient_equals_finite_differences():
    f, rng = _small_field(2, 5)
    seqs = [[(0, 1, f"s{rng.integers(2)}") for _ in range(n)] for n in (3, 2)]
    labels = [[0, 1, 2], [0, 3]]
    m = range(len(pii.LABELS))

    def loss():
        out = 0.0
        for s, y in zip(seqs, labels):
            ids, _ = f.batch([s])
            every = np.array([_score(f, ids, z) for z in itertools.product(m, repeat=len(s))])
            out += _score(f, ids, y) - every.max() - np.log(np.exp(every - every.max()).sum())
        return out

    want_e, want_t = f.gradient(*f.batch(seqs), labels)
    for array, grad, places in ((f.emit, want_e, [(2, 2, 0), (1, 3, 2), (2, 3, 5), (3, 0, 1)]), (f.trans, want_t, [(0, 1), (1, 2), (0, 0), (3, 4)])):
        for at in places:
            old, h = array[at], 1e-5
            array[at] = old + h
            up = loss()
            array[at] = old - h
            down = loss()
            array[at] = old
            assert abs((up - down) / (2 * h) - grad[at]) < 1e-5


def test_windows_give_the_spans_of_whole_lines(field):
    for text, _ in pii.labelled_table(200, seed=21):
        toks = pii.tokenise(text)
        base = pii.base_spans(text)
        want = pii._free(pii._found(text, toks, field.decode([toks])[0]), base)
        assert sorted({*want, *base}) == sorted(pii.find_spans([text], field)[0][1])


def test_field_finds_most_spans_of_new_lines(field):
    lines = pii.labelled_table(300, seed=99)
    true = got = hit = 0
    for (text, spans), (_, found) in zip(lines, pii.find_spans([t for t, _ in lines], field)):
        true, got, hit = true + len(spans), got + len(found), hit + len(set(spans) & set(found))
    assert hit / true > 0.9 and hit / got > 0.9


def test_a_long_line_without_blanks_takes_linear_time(field):
    def line(n):
        return "".join("字" * 400 + str(4_800_000_000 + i) for i in range(n // 410))

    took = []
    for n in (100_000, 1_000_000):
        t = time.perf_counter()
        assert pii.find_spans([line(n)], field)[0][0] == []
        took.append(time.perf_counter() - t)
    assert took[1] < 30 * max(took[0], 0.05)
    dense = ",".join(str(i * 7919) for i in range(30_000)) + ",(555) 123-4567,"
    assert max(map(len, pii.sequences(dense))) > 10 * pii.PIECE
    assert pii.find_spans([dense + " call (555) 123-4567 now"], field)[0][1][-1][2] == "phone"


def test_pieces_cover_a_run_once():
    for n in (1, 511, 512, 513, 1000, 5000):
        labels = [i for _, _, a, b in pii.pieces(n) for i in range(a, b)]
        assert labels == list(range(n))
        assert all(lo <= a <= b <= hi and hi - lo <= pii.PIECE for lo, hi, a, b in pii.pieces(n))


def test_mistyped_cards_and_overrun_phones_are_added(field):
    got = pii.find_spans(["nte 97.51.17.173 ueadoos 9807915762804490 raie", "Des +1 (826) 555-4081 190.137.223.204 du"], field)
    assert ("card" in {k for _, _, k in got[0][1]}) and not any(k == "card" for _, _, k in got[0][0])
    assert ("phone" in {k for _, _, k in got[1][1]}) and not any(k == "phone" for _, _, k in got[1][0])
