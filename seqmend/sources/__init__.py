"""Records composed from tables, samples and damage."""
