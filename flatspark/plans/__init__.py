"""The iterative methods. The loop is the driver's; each round is one fresh plan over the base scan."""
