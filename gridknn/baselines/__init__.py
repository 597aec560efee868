"""Methods the grid-ordered join is compared with."""
