"""Graph operators: primitives, orders and colourings, exact kernels, partitioners, incumbent stores, the solve stage and the engine."""
