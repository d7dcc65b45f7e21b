"""Every time step analysed as it closes."""
