"""Table-level operators: graphs, clone pairs, forest, subgraphs, ranking, baselines, measures."""
