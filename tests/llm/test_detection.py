"""Forms of personal data and secrets beyond those of the given tables."""

import time

import pytest

from mediator.llm import surrogates

LONG = "s3cr3t" * 100


@pytest.mark.parametrize(
    "text, kind, entity",
    [
        (f"password={LONG} end", "secret", LONG), (f"token = {LONG}", "secret", LONG), ("token=abcdwxyz", "secret", "abcdwxyz"), ("password: hunter", "secret", "hunter"), ("Password=hunter", "secret", "hunter"), ("PASSWORD : hunter", "secret", "hunter"),
        ("password='hunter'", "secret", "hunter"), ('{"token": "abcdwxyz", "user": "bob"}', "secret", "abcdwxyz"), ('token = ab"cd', "secret", 'ab"cd'), ('token = ab"-cd', "secret", 'ab"-cd'), ("'password=hunter'", "secret", "hunter"),
        ("call (385) 555-1563 now", "phone", "(385) 555-1563"), ("call 385-555-1563.", "phone", "385-555-1563"), ("call 385.555.1563", "phone", "385.555.1563"), ("call +49 30 1234567, please", "phone", "+49 30 1234567"), ("+1 (385) 555-1563", "phone", "+1 (385) 555-1563"), ("1-385-555-1563", "phone", "1-385-555-1563"),
        ("card 3782 822463 10005", "card", "3782 822463 10005"), ("card 378282246310005", "card", "378282246310005"), ("card 4222222222222", "card", "4222222222222"), ("card 4111 1111 1111 1111", "card", "4111 1111 1111 1111"), ("1000 385-555-1563", "phone", "385-555-1563"),
    ],
)
def test_forms(text, kind, entity):
    assert [(k, e) for *_, k, e in surrogates.entities(text)] == [(kind, entity)]
    assert entity not in text.replace(entity, surrogates.surrogate("k", kind, entity))


def test_no_entity():
    for text in ("card 378282246310006", "the password is short", "tokens of 12 words", "12345 and 678"):
        assert not list(surrogates.entities(text)), text


def test_surrogates_keep_their_form():
    s = surrogates.surrogate("k", "card", "3782 822463 10005")
    assert s[0] == "3" and surrogates._luhn(s.replace(" ", "")) == 0 and [len(x) for x in s.split()] == [4, 6, 5]
    assert surrogates.surrogate("k", "phone", "+49 30 1234567").startswith("+49 ") and surrogates.surrogate("k", "phone", "+493012345678").startswith("+49")
    assert surrogates.surrogate("k", "phone", "1-385-555-1563").startswith("1-")


def test_time_in_proportion():
    for text in ("1" * 300_000, "password " * 30_000, "password=" * 30_000, "token" + " " * 300_000, "1234 " * 60_000, "+1 " * 100_000, "password=" + "a'" * 150_000, "password=abcd" + "'" * 300_000 + " "):
        t = time.time()
        list(surrogates.entities(text))
        assert time.time() - t < 5
