"""Rival strategies that the engine is compared with; each gives the pairs the engine gives, or says that it ran out of budget."""
