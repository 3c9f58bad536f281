"""A small element reader for pages: tags with their parents."""

from __future__ import annotations

from html.parser import HTMLParser

VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())


class _Elements(HTMLParser):
    """Records (number, parent number, tag); script and style content is text for this parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.found: list[tuple[int, int, str]] = []
        self.open: list[tuple[int, str]] = []

    def handle_starttag(self, tag, attrs):
        number = len(self.found)
        self.found.append((number, self.open[-1][0] if self.open else -1, tag))
        if tag not in VOID:
            self.open.append((number, tag))

    def handle_startendtag(self, tag, attrs):
        self.found.append((len(self.found), self.open[-1][0] if self.open else -1, tag))

    def handle_endtag(self, tag):
        for k in range(len(self.open) - 1, -1, -1):
            if self.open[k][1] == tag:
                del self.open[k:]
                return


def elements_of(html: str | None) -> list[tuple[int, int, str]]:
    """(number, parent number or -1, tag) of the elements of a page in document order."""
    if not html:
        return []
    reader = _Elements()
    reader.feed(html)
    reader.close()
    return reader.found
