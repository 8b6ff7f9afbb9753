"""Points, initialisers, assignment, update, fitting, baselines and measures."""
