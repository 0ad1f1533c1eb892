"""Puts the repository on the path, also where only one folder of tests is run."""
