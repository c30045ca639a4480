"""How things are laid out and run: scratch tables, dense positions, plan-shape checks."""
