"""DataFrame operators: labels, vocabulary, encoding, matching, decisions, clusters, measures, baselines."""
