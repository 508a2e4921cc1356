"""Linear-score models over entity and attribute tables, evaluated where the data lies."""
