"""Secrets beyond the lengths and forms that the lexed layer once stopped at."""

import random
import string
import time

import pytest

from graphshard.llm import secrets

R = random.Random(5)


def made(n):
    return "".join(R.choice(string.ascii_letters + string.digits) for _ in range(n))


LONG, B, C, PIECES = made(900), made(20), made(24), [made(8) for _ in range(40)]
FRAMED = "-----BEGIN PRIVATE KEY-----\\n" + LONG + "\\n-----END PRIVATE KEY-----"


@pytest.mark.parametrize("text, want", [
    (f'client_secret = "{LONG}"', [LONG]), (f"client_secret: {LONG}", [LONG]), (f'"private_key": "{FRAMED}"', [FRAMED]),
    (f"password = '{B}\"x{C}'", [f'{B}"x{C}']), (f'password = "{B}\\"{C}"', [f'{B}\\"{C}']), (f"SA = '{{\"type\": \"x\", \"private_key\": \"{LONG}\"}}'", [LONG]),
    ("password = " + " + ".join(f'"{p}"' for p in PIECES), PIECES), ("password = " + " +\n  ".join(f'"{p}"' for p in PIECES), PIECES),
    ("x" * 100 + f'_password = "{B}"', [B]), (f'password{" " * 40}={" " * 30}"{B}"', [B]),
    (f'password: str = "{B}"', [B]), (f'password: Optional[Dict[str, str]] = "{B}"', [B]), (f'config["db"]["password"] = "{B}"', [B]),
])
def test_whole_literals_are_reported_and_redacted(text, want):
    assert [text[a:b] for a, _, b in secrets.lexed_spans(text)] == want
    assert not any(w in secrets.redacted(text) for w in want) and want[-1][-8:] not in secrets.redacted(text)


def test_work_stays_in_proportion():
    for t in ("a.a-" * 100_000, "auth=" * 20_000, 'a=a+"x"\n' * 10_000, 'a="q9Z8"\n' + "a=a+a\n" * 2_000, 'a:[" ' * 20_000, 'a="\\' * 20_000):
        at = time.process_time()
        secrets.lexed_spans(t)
        assert time.process_time() - at < 20
