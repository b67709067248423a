"""Rule language: formulas over attributes, their complements, satisfiability, natural rule sets and random rules."""
