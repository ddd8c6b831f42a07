"""Small functions that operators share: storage of intermediate tables, ranks, norms."""
