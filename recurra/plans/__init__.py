"""Rules, factorisations, the cost model, and the choice between evaluation forms."""
