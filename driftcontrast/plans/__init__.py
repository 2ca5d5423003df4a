"""How work is put into jobs, and checks on physical plans."""
