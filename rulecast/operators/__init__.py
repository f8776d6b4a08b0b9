"""DataFrame operators: atoms, trigger matching, the level cascade, changes, publication."""
