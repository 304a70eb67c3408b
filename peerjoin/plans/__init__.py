"""Query forms, legality, facts and the choice between strategies."""
