"""DataFrame operators: profiles, distances, clustering, language models, retrieval, vectors, rules."""
