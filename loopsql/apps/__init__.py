"""Ready programs: graphs, ranking, clustering, factorisation, reachability."""
