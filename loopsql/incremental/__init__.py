"""Update algebra, distribution rules, and incremental loops."""
