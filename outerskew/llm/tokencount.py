"""Greedy longest-match token counts by a linear automaton.

The vocabulary's trie gets, for each node, a failure link and the number of tokens popped on the way to
it.  Reading a word is then one pass over its characters: when the next character has no edge, add the
node's popped count and follow its link.  No piece is ever built.  Words repeat, so each worker keeps the
counts of recent words in a bounded table.
"""

from __future__ import annotations

from collections import Counter, deque
from functools import lru_cache

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MARK = "▁"
CACHED = 500_000


class LongestMatch:
    """Counts the pieces of words under greedy longest match from the left.

    A word is `mark` and its characters.  Where no piece matches, one character is taken alone and counts as
    its UTF-8 bytes, as in a vocabulary with byte fallback.
    """

    def __init__(self, pieces, mark: str = MARK):
        self.mark = mark
        self.edge: list[dict[str, int]] = [{}]
        depth, final, path = [0], [False], [""]
        for p in pieces:
            node = 0
            for c in p:
                if c not in self.edge[node]:
                    self.edge[node][c] = len(self.edge)
                    self.edge.append({})
                    depth.append(depth[node] + 1)
                    final.append(False)
                    path.append(c)
                node = self.edge[node][c]
            final[node] = node != 0
        # link[v]: where reading goes on after popped[v] tokens, when v has no edge for the next character.
        # The text of v less the tokens popped is the text of link[v].
        self.link, self.popped = [-1] * len(self.edge), [0] * len(self.edge)
        todo = deque(v for v in self.edge[0].values())
        parent = {v: u for u, e in enumerate(self.edge) for v in e.values()}
        while todo:
            v = todo.popleft()
            todo.extend(self.edge[v].values())
            if final[v]:
                self.link[v], self.popped[v] = 0, 1
                continue
            u, c = parent[v], path[v]
            if u == 0:  # a single character that is no piece: bytes
                self.link[v], self.popped[v] = 0, len(c.encode("utf-8", "surrogatepass"))
                continue
            at, n = self.link[u], self.popped[u]
            while True:
                nxt = self.edge[at].get(c)
                if nxt is not None:
                    self.link[v], self.popped[v] = nxt, n
                    break
                if at == 0:
                    self.link[v], self.popped[v] = 0, n + len(c.encode("utf-8", "surrogatepass"))
                    break
                n += self.popped[at]
                at = self.link[at]

    def count(self, word: str) -> int:
        node = n = 0
        edge, link, popped = self.edge, self.link, self.popped
        for c in self.mark + word:
            nxt = edge[node].get(c)
            while nxt is None and node:
                n += popped[node]
                node = link[node]
                nxt = edge[node].get(c)
            if nxt is None:
                n += len(c.encode("utf-8", "surrogatepass"))
            else:
                node = nxt
        while node:
            n += popped[node]
            node = link[node]
        return n


@lru_cache(2)
def automaton(path: str) -> LongestMatch:
    """The automaton of a SentencePiece model's ordinary pieces."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    ids = range(sp.get_piece_size())
    return LongestMatch([sp.id_to_piece(i) for i in ids if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))])


_counts: dict[str, dict[str, int]] = {}


def count_tokens(docs: DataFrame, model_path: str, *, id_col="doc_id", text_col="text") -> DataFrame:
    """(doc_id, n_words, n_tokens) for every row, over its whole text; words are separated by white space.

    Null and empty texts have no words and no tokens.  Repeated rows and null ids are kept; an empty table
    gives no rows; other columns are not read.
    """

    def run(batches):
        auto = automaton(model_path)
        known = _counts.setdefault(model_path, {})
        for b in batches:
            words, tokens = [], []
            for t in b["t"]:
                w = Counter(t.split()) if t else {}
                n = 0
                for x, k in w.items():
                    c = known.get(x)
                    if c is None:
                        c = auto.count(x)
                        if len(x) <= 64:
                            if len(known) >= CACHED:
                                known.clear()
                            known[x] = c
                    n += c * k
                words.append(sum(w.values()) if w else 0)
                tokens.append(n)
            yield pd.DataFrame({"doc_id": b["doc_id"], "n_words": words, "n_tokens": tokens})

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("t")).mapInPandas(run, "doc_id long, n_words long, n_tokens long")
