"""The plans that the analysis should choose, as SQL values.

NODES: number, operator, strategy, whether it is static, columns it is partitioned by and ordered by.
EDGES: from, to, how the data is shipped, what is done on arrival.
"""

NODES = {
    "components": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'source', 'scan, cached by (src)', true, 'src', 'src'),
        (2, 'match', 'merge join', false, '', ''),
        (3, 'reduce', 'hash aggregate', false, 'vid', ''),
        (4, 'state', 'index(rewrite)', false, 'vid', 'vid'),
        (5, 'match', 'hash join', false, 'vid', '')""",
    "pagerank": """
        (0, 'source', 'scan, cached by (vid)', true, 'vid', 'vid'),
        (1, 'frontier', 'scan', false, '', ''),
        (2, 'source', 'scan, cached by (src)', true, 'src', 'src'),
        (3, 'match', 'merge join', false, '', ''),
        (4, 'cogroup', 'merge of groups', false, 'vid', ''),
        (5, 'map', 'pipelined', false, 'vid', '')""",
    "paths": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'source', 'scan, cached by (src)', true, 'src', 'src'),
        (2, 'match', 'merge join', false, '', ''),
        (3, 'reduce', 'hash aggregate', false, 'vid', ''),
        (4, 'state', 'index(rewrite)', false, 'vid', 'vid'),
        (5, 'match', 'hash join', false, 'vid', '')""",
    "core": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'source', 'scan, cached by (src)', true, 'src', 'src'),
        (2, 'match', 'merge join', false, '', ''),
        (3, 'reduce', 'hash aggregate', false, 'vid', ''),
        (4, 'state', 'index(rewrite)', false, 'vid', 'vid'),
        (5, 'match', 'hash join', false, 'vid', ''),
        (6, 'map', 'pipelined', false, 'vid', '')""",
    "descent": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'source', 'scan', true, '', ''),
        (2, 'cross', 'nested loop', false, '', ''),
        (3, 'reduce', 'hash aggregate', false, '', ''),
        (4, 'cross', 'nested loop', false, '', '')""",
    "factors": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'source', 'scan, cached by (u)', true, 'u', 'u'),
        (2, 'match', 'merge join', false, 'u', 'u'),
        (3, 'match', 'broadcast right', false, 'u', 'u'),
        (4, 'map', 'pipelined', false, 'key', 'key'),
        (5, 'map', 'pipelined', false, '', ''),
        (6, 'union', 'pipelined', false, '', ''),
        (7, 'reduce', 'hash aggregate', false, 'key', ''),
        (8, 'match', 'hash join', false, 'key', '')""",
    "vertex components": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'map', 'pipelined', false, '', ''),
        (2, 'source', 'scan, cached by (src)', true, 'src', 'src'),
        (3, 'match', 'merge join', false, '', ''),
        (4, 'reduce', 'hash aggregate', false, 'vid', ''),
        (5, 'state', 'index(rewrite)', false, 'vid', 'vid'),
        (6, 'match', 'hash join', false, 'vid', '')""",
    "vertex pagerank": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'map', 'pipelined', false, '', ''),
        (2, 'source', 'scan, cached by (src)', true, 'src', 'src'),
        (3, 'match', 'merge join', false, '', ''),
        (4, 'reduce', 'hash aggregate', false, 'vid', ''),
        (5, 'match', 'hash join', false, 'vid', '')""",
    "vertex paths": """
        (0, 'frontier', 'scan', false, '', ''),
        (1, 'map', 'pipelined', false, '', ''),
        (2, 'source', 'scan, cached by (src)', true, 'src', 'src'),
        (3, 'match', 'merge join', false, '', ''),
        (4, 'reduce', 'hash aggregate', false, 'vid', ''),
        (5, 'state', 'index(rewrite)', false, 'vid', 'vid'),
        (6, 'match', 'hash join', false, 'vid', '')""",
}

EDGES = {
    "components": """
        (0, 2, 'hash(vid)', 'sort(vid)'),
        (1, 2, 'forward', ''),
        (2, 3, 'hash(vid)', 'combine'),
        (3, 5, 'forward', ''),
        (4, 5, 'forward', '')""",
    "pagerank": """
        (1, 3, 'hash(vid)', 'sort(vid)'),
        (2, 3, 'forward', ''),
        (0, 4, 'forward', ''),
        (3, 4, 'hash(vid)', 'combine'),
        (4, 5, 'forward', '')""",
    "paths": """
        (0, 2, 'hash(vid)', 'sort(vid)'),
        (1, 2, 'forward', ''),
        (2, 3, 'hash(vid)', 'combine'),
        (3, 5, 'forward', ''),
        (4, 5, 'forward', '')""",
    "core": """
        (0, 2, 'hash(vid)', 'sort(vid)'),
        (1, 2, 'forward', ''),
        (2, 3, 'hash(vid)', 'combine'),
        (3, 5, 'forward', ''),
        (4, 5, 'forward', ''),
        (5, 6, 'forward', '')""",
    "descent": """
        (1, 2, 'forward', ''),
        (0, 2, 'broadcast', ''),
        (2, 3, 'hash()', 'combine'),
        (0, 4, 'forward', ''),
        (3, 4, 'broadcast', '')""",
    "factors": """
        (0, 2, 'hash(key)', 'sort(key)'),
        (1, 2, 'forward', ''),
        (2, 3, 'forward', ''),
        (0, 3, 'broadcast', 'build'),
        (3, 4, 'forward', ''),
        (3, 5, 'forward', ''),
        (4, 6, 'forward', ''),
        (5, 6, 'forward', ''),
        (6, 7, 'hash(key)', 'combine'),
        (0, 8, 'hash(key)', ''),
        (7, 8, 'forward', '')""",
    "vertex components": """
        (0, 1, 'forward', ''),
        (1, 3, 'hash(vid)', 'sort(vid)'),
        (2, 3, 'forward', ''),
        (3, 4, 'hash(vid)', 'combine'),
        (4, 6, 'forward', ''),
        (5, 6, 'forward', '')""",
    "vertex pagerank": """
        (0, 1, 'forward', ''),
        (1, 3, 'hash(vid)', 'sort(vid)'),
        (2, 3, 'forward', ''),
        (3, 4, 'hash(vid)', 'combine'),
        (0, 5, 'hash(vid)', ''),
        (4, 5, 'forward', '')""",
    "vertex paths": """
        (0, 1, 'forward', ''),
        (1, 3, 'hash(vid)', 'sort(vid)'),
        (2, 3, 'forward', ''),
        (3, 4, 'hash(vid)', 'combine'),
        (4, 6, 'forward', ''),
        (5, 6, 'forward', '')""",
}
