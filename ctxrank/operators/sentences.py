"""A table function: the sentences of a text."""

from __future__ import annotations


class Sentences:
    """(number, sentence) of every non-blank sentence, cut at full stops."""

    def eval(self, text: str):
        for number, s in enumerate((text or "").split(".")):
            if s.strip():
                yield number, s
