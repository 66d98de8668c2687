"""How plans are run: scratch space, checkpoints, and the choice of a join for each step."""
