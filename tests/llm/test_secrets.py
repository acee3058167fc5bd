import base64
import gzip
import hashlib
import re
import zlib
from urllib.parse import quote

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tagatlas.llm import secrets
from tagatlas.llm.secrets import Span, secret_spans

PLAIN = 'password = "hunter2hunter2"'
KEY = "AKIA" + "Q" * 16


def brute(text):
    out = []
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        out += [Span("assign", *m.span())] * (len(m[2]) >= 12)
    out += [Span("access", *m.span()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 18]
    return out + [Span("hex", *m.span()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 16]


@settings(max_examples=500, deadline=None)
@given(st.lists(st.sampled_from(["password", "PassWD", "toKen", "ſecret", "api_key", "apikey", "=", " : ", '"', "'", "AKIA", "ABCD1234EFGH56", "0123456789abcdef", "f", "x", "é", "value-value", "\n", "a" * 15]), max_size=14).map("".join))
def test_plain_spans(text):
    assert sorted(secret_spans(text)[0]) == sorted(brute(text))


def layers(text):
    b64 = lambda b: base64.b64encode(b).decode()
    return {
        "url": quote(text, safe=""), "twice": quote(quote(text, safe=""), safe=""), "base64": b64(text.encode()), "urlsafe": base64.urlsafe_b64encode(text.encode()).decode().rstrip("="),
        "gzip": b64(gzip.compress(text.encode())), "zlib": b64(zlib.compress(text.encode())), "nested": b64(quote(b64(text.encode()), safe="").encode()), "escaped": "".join(f"\\u{ord(c):04x}" for c in text),
        "hex_escaped": "".join(f"\\x{ord(c):02x}" for c in text), "entities": "".join(f"&#{ord(c)};" for c in text), "url_in_gzip": b64(gzip.compress(quote(text, safe="").encode())),
    }


@pytest.mark.parametrize("kind", list(layers("")))
@pytest.mark.parametrize("secret", [PLAIN, KEY])
def test_wrapped_secrets_are_found_where_they_stand(kind, secret):
    before = "see é "
    text = f"{before}{layers(secret)[kind]} end"
    plain, every = secret_spans(text)
    added = [s for s in every if s not in plain]
    want = "assign" if secret == PLAIN else "access"
    inside = [s for s in added if s.kind == want and s.start >= len(before) and s.end <= len(text) - 4]
    assert inside or (secret == KEY and any(s.kind == want for s in plain))
    assert set(plain) <= set(every)


def test_half_encoded_names_and_exact_places():
    text = "x pass%77ord=abcdefghijkl y"
    plain, every = secret_spans(text)
    assert plain == [] and every == [Span("assign", 2, 25)]
    assert text[2:25] == "pass%77ord=abcdefghijkl"


def test_decoding_does_not_repeat_what_is_plain():
    text = f"{PLAIN} and %41 then {KEY}"
    plain, every = secret_spans(text)
    assert plain == every and len(plain) == 2


def test_cycles_and_broken_pieces_end():
    for text in ("%25" * 300, "%25252525", "\\u005cu005c", "A" * 4000, "%zz%4", "%ff%fe", "H4sIAAAAAAAA" * 20, base64.b64encode(gzip.compress(b"x")[:-4]).decode(), "&#99999999;&#xD800;"):
        plain, every = secret_spans(text)
        assert set(plain) <= set(every)


def test_order_of_spans():
    text = 'token="0123456789abcdef0123"'
    plain, _ = secret_spans(text)
    assert secrets.joined(plain) == "assign:0:27,hex:7:27"


def test_table(edge, empty):
    got = {r.doc_id: r for r in secrets.scanned(edge).collect()}
    assert got[1].spans == got[2].spans == "" and got[1].n_hex == 0
    assert secrets.scanned(edge).count() == 10 and secrets.scanned(empty).count() == 0
    assert secrets.scanned(edge).columns == ["doc_id", "source", "slot", "score", "n_tokens", "n_assign", "n_access", "n_hex", "base_spans", "spans"]


def kinds_in(raw):
    """Kinds that are found in a document that holds ``raw`` in base64; all at the place of the piece."""
    piece = base64.b64encode(raw).decode()
    plain, every = secret_spans(f"see {piece} end")
    return {s.kind for s in every if s not in plain and s[1:] == (4, 4 + len(piece.rstrip("=")) + piece.count("="))}


@pytest.mark.parametrize("pack", [gzip.compress, zlib.compress])
@pytest.mark.parametrize("gap", [b"", b"\0\0\0\0\0"])
def test_all_members_and_what_follows_are_scanned(pack, gap):
    harmless = pack(b"nothing to see in here")
    assert kinds_in(harmless) == set()
    assert kinds_in(harmless + gap + pack(PLAIN.encode())) == {"assign"}
    assert kinds_in(harmless + gap + pack(b"more words") + gap + zlib.compress(PLAIN.encode())) == {"assign"}
    assert kinds_in(gzip.compress(harmless + pack(PLAIN.encode()))) == {"assign"}
    assert kinds_in(harmless + f"then {PLAIN}".encode()) == {"assign"}
    assert kinds_in(pack(PLAIN.encode()) + pack(b"cut off " * 9)[:-6]) == {"assign"}


@pytest.mark.parametrize("seed", range(30))
def test_large_layers_are_scanned_in_windows(monkeypatch, seed):
    rng = __import__("random").Random(seed)
    words = ["some words", "é", "a %41 b", "x=1", "y :", "\n", ".\n", "= ", "%3d", "\\u003d", "password", base64.b64encode(b"no secret " * 20).decode(), "z" * 90]
    text = " ".join(rng.choice(words) for _ in range(500))
    hidden = rng.choice([PLAIN, "password   =   hunter2hunter2", "pass%77ord %3d hunter2hunter2", "password \\u003d hunter2hunter2", base64.b64encode(b"\x41" * 50 + b" " + PLAIN.encode()).decode()])
    at = rng.randrange(len(text))
    at = text.find(" ", at) + 1
    raw = gzip.compress(gzip.compress((text[:at] + hidden + " " + text[at:]).encode()))
    whole = kinds_in(raw)
    monkeypatch.setattr(secrets, "LAYER_BYTES", rng.choice([100, 700, 3000]))
    monkeypatch.setattr(secrets, "PIECE", rng.choice([7, 50, 400]))
    assert "assign" in whole and kinds_in(raw) == whole


def test_a_layer_past_the_bytes_that_are_held(monkeypatch):
    monkeypatch.setattr(secrets, "LAYER_BYTES", 1 << 12)
    assert kinds_in(gzip.compress(b"plain words here " * 4000 + PLAIN.encode())) == {"assign"}
    assert kinds_in(gzip.compress(b"plain words here " * 4000)) == set()


def test_layers_that_are_no_whole_text():
    assert kinds_in(("é à " + PLAIN).encode("latin-1")) == {"assign"}
    assert kinds_in(bytes(range(12)) + PLAIN.encode() + b"\xff\xfe") == {"assign"}
    assert kinds_in(gzip.compress(b"\x80" * 50 + PLAIN.encode())) == {"assign"}
    assert secret_spans("x %fftoken%3dabcdefghijklm%fe y")[1] == [Span("assign", 5, 26)]


@pytest.mark.parametrize("width", [16, 20, 40, 76])
def test_wrapped_digits(width):
    digits = base64.b64encode(("line " + PLAIN + " and some more text to wrap it").encode()).decode()
    text = "see:\n" + "\n".join(digits[k : k + width] for k in range(0, len(digits), width)) + "\n. end"
    assert any(s.kind == "assign" and s.start >= 5 for s in secret_spans(text)[1])


@pytest.mark.parametrize(("sign", "again", "last"), [("%", "25", "77"), ("\\", "u005c", "u0077"), ("&", "#38;", "#119;"), ("%", "5cu0025", "77"), ("\\", "x5c", "x77")])
def test_long_chains_of_escapes_take_linear_time(sign, again, last):
    import time

    spent = []
    for n in (3, 20, 4000, 40_000):
        text = f"pass{sign}{again * n}{last}ord=hunter2hunter2"
        began = time.perf_counter()
        _, every = secret_spans(text)
        spent.append(time.perf_counter() - began)
        assert Span("assign", 0, len(text)) in every
    assert spent[3] < 40 * max(spent[2], 0.01)


def test_query_on_the_table(spark, sf):
    """Counts and plain spans of whole texts against the patterns, and every plain span among all spans."""
    from tagatlas.llm import queries

    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    rows = queries.op6_secrets(spark, sf).collect()
    assert len(rows) == len(texts)
    for r in rows:
        want = sorted(brute(texts[r.doc_id]), key=lambda s: (s.start, secrets.KINDS.index(s.kind)))
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(s.kind == k for s in want) for k in secrets.KINDS)
        assert r.base_sha256 == hashlib.sha256(secrets.joined(want).encode()).hexdigest()
        assert set(filter(None, secrets.joined(want).split(","))) <= set(r.spans.split(","))
