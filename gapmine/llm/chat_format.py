"""A chat template with reversible escaping: turns become one text with loss spans, and can be read back from it."""

from __future__ import annotations

import re

#: Strings that models take as control tokens. None is a proper prefix or suffix overlap of another.
CONTROL = ("<|im_start|>", "<|im_end|>", "<|endoftext|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")
START, END = "<|im_start|>", "<|im_end|>"
#: Put behind the first character of a control string inside a text, once more for each time it is already there.
MARK = "⁠"
_FOUND = re.compile("|".join(f"{re.escape(c[0])}{MARK}*{re.escape(c[1:])}" for c in sorted(CONTROL, key=len, reverse=True)))
_MARKED = re.compile("|".join(f"{re.escape(c[0])}{MARK}+{re.escape(c[1:])}" for c in sorted(CONTROL, key=len, reverse=True)))


def escape(text: str) -> str:
    return _FOUND.sub(lambda m: m[0][0] + MARK + m[0][1:], text)


def unescape(text: str) -> str:
    return _MARKED.sub(lambda m: m[0][0] + m[0][2:], text)


def _role_out(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n"))


def _role_in(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role))


def render(turns: list[tuple[str, str]], learned: str = "assistant") -> tuple[str, list[tuple[int, int]]]:
    """(text, spans of code points that count for the loss): the texts of the learned role, without marks between."""
    parts, spans, at = [], [], 0
    for role, text in turns:
        head, body = f"{START}{_role_out(role)}\n", escape(text)
        at += len(head)
        if role == learned:
            spans.append((at, at + len(body)))
        parts += (head, body, END, "\n")
        at += len(body) + len(END) + 1
    return "".join(parts), spans


def parse(formatted: str) -> list[tuple[str, str]]:
    """The turns of a rendered text."""
    turns = []
    for part in formatted.split(START)[1:]:
        head, _, rest = part.partition("\n")
        turns.append((_role_in(head), unescape(rest[: rest.rindex(END)])))
    return turns


def masked(formatted: str, spans: list[tuple[int, int]]) -> str:
    """All text under the loss mask, unescaped."""
    return "".join(unescape(formatted[a:b]) for a, b in spans)
