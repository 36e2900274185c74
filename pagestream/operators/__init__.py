"""DataFrame operators: feeds, page keys, blocks, address trie, classification, retention, measures, baselines."""
