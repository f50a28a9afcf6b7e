"""Table processors.  All lanes give the same cells; they differ in how work is laid out for the machine.

Inside a table cells are addressed by what remains: row a stands for the last a nodes of the left subtree, column b for
the last b nodes of the right one, so cell (0, 0) compares nothing with nothing and the table's far corner is the whole pair.
"""
