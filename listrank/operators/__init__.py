"""Steps that methods are made of: sketches, exploration, cuts, reduction, retrieval, measures."""
