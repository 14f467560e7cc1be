"""The labelled table of the extraction tree: small web pages in which every block of main text begins with MARK."""

from __future__ import annotations

import re

MARK = "§"
#: Page layouts. {n} stands for n words, {n*} for n words inside a link; ~ for MARK.
LAYOUTS = (
    # an article element between menu, advert and footer
    "<nav><ul><li>{1*}<li>{1*}<li>{2*}<li>{1*}</ul></nav><div class=ad>{12}</div><article><h1>~{9}</h1><p>~{80}<p>~{7}<p>~{150}<p>~{3}</article><footer>{9}</footer>",
    "<nav>{6*}</nav><article><h1>~{11}</h1><p>~{13}</article><footer>{8} {3*}</footer>",
    "<nav><ul><li>{1*}<li>{1*}</ul></nav><div class=ad>{40}</div><article><h1>~{10}</h1><p>~{6}</article><footer>{14}</footer>",
    "<header><a href=/>{2}</a> {3}</header><article><h1>~{5}</h1><p>~{1}<p>~{10} {30*}<aside>{60}</aside><p>~{2}</article><aside>{35}<p>{4*}</aside><section id=comments><p>{90}<p>{40}</section>",
    "<article><header><h1>~{4}</h1><p>~{6}</header><p>~{55}<p>~{40}<footer>{5} {3*}</footer></article>",
    "<main><h1>~{8}</h1><p>~{120}<p>~{60}<div class=related-posts><h3>{2}</h3><ul><li>{6*}<li>{7*}</ul></div></main><div id=comments class=comments-area><h2>{2}</h2><p>{200}<p>{45}</div><footer>{6}</footer>",
    "<nav>{4*}</nav><main><article><h1>~{5}</h1><p>~{9} {2*}<p>~{3}<ul><li>~{9} {5*}<li>~{4} {2*}<li>~{21} {9*}</ul></article><aside>{12}</aside></main>",
    "<div class=cookie-notice>{17}</div><article><h1>~{4}</h1><p>~{7} {4*}<p>~{2}<p>~{1}<div class=share-buttons>{1*} {1*}</div><p>~{5} {3*}</article><footer>{16}</footer>",
    "<nav>{3*}</nav><article><h1>~{5}</h1><p>~{30}<p>~{6}</article>",
    "<article><h1>~{7}</h1><p>~{4}</article><nav>{3*}</nav>",
    "<nav>{4*}</nav><article><p>~{80}</article>",
    "<nav>{3*}</nav><article>~{5}</article>",
    "<ul><li>{2*}<li>{3*}</ul><article><p>~{14}<ul><li>~{6*}<li>~{8*}</ul><p>~{9}</article><ul><li>{4*}<li>{6*}</ul>",
    "<nav>{3*}</nav><main><p>~{25}<p>~{3} {4*}<p>~{12*}</main>",
    "<nav>{2*}</nav><article><h2>~{7}</h2><blockquote>~{14}</blockquote><p>~{70}<table><tr><td>~{2}<td>~{3}</table></article><div class=newsletter-signup><h3>{4}</h3><form>{9}</form></div><footer>{20}</footer>",
    # elements whose class or id speaks of surroundings but which hold the article
    "<div class='layout sidebar-right'><article><h1>~{6}</h1><p>~{60}<p>~{45}<p>~{8}</article><div class=sidebar><p>{12}<ul><li>{3*}<li>{4*}</ul></div></div><footer>{7}</footer>",
    "<nav>{5*}</nav><article class='post tags-news'><h1>~{6}</h1><p>~{40}<p>~{90}<p>~{5}</article><footer>{12}</footer>",
    "<article class='post social-science'><h1>~{8}</h1><p>~{75}<p>~{20}</article><div class=social-links>{3*}</div>",
    "<div class=share><nav>{3*}</nav><article><h1>~{5}</h1><p>~{35}<p>~{50}</article></div>",
    "<div id=page-header-wrapper class=widget><div class=header>{4}</div><main><h1>~{6}</h1><p>~{65}<p>~{25}</main><div class=footer>{10}</div></div>",
    "<form id=aspnet><div class=menu>{4*}</div><article><h1>~{7}</h1><p>~{50}<p>~{80}</article><div class=footer>{9}</div></form>",
    "<div class=search-page><div class=share><h1>~{6}</h1><p>~{90}<p>~{70}<p>~{30}</div><div class=search>{3}</div></div>",
    "<div class=share><h1>~{4}</h1><p>~{100}<p>~{75}</div>",
    "<nav>{2*}</nav><div class=share><h1>~{4}</h1><p>~{100}<p>~{75}</div><div class=ad>{20}</div><div class=sidebar>{33}</div><footer>{3}</footer>",
    "<div class=comment-policy-layout><div><h1>~{7}</h1><p>~{110}<p>~{60}</div></div><div class=legal>{15}</div>",
    # surroundings told by class or id alone, inside and outside the article
    "<div id=menu>{1*} {1*} {2*}</div><div class=content><h1>~{8}</h1><p>~{70}<p>~{30}<div class=advertisement>{25}</div><p>~{45}</div><div class=sidebar>{30}</div><div id=footer>{12}</div>",
    "<div class=site-header>{3}</div><div class=post><h2>~{5}</h2><p>~{45}<p>~{12}<p>~{38}<div class=post-tags>{2*} {1*}</div></div><div class=comments><p>{60}<p>{25}<p>{15}</div><div class=copyright>{9}</div>",
    "<div class=banner>{20}</div><div class=entry><h1>~{6}</h1><p>~{25}<p>~{60}</div><div class=related><p>{18}<p>{22}</div>",
    "<div class=popup-overlay><p>{30}</div><div id=main><h1>~{9}</h1><p>~{85}<p>~{15}</div><div class=newsletter><p>{24}</div>",
    "<article><h1>~{6}</h1><p>~{60}<div class=ad-container><p>{22}</div><p>~{35}<div class=comments><article class=comment><p>{30}</article><article class=comment><p>{50}</article></div></article>",
    "<aside><article><h3>{5}</h3><p>{12}</article></aside><main><article><h1>~{7}</h1><p>~{95}<p>~{40}</article></main><aside><article><h3>{4}</h3><p>{14}</article></aside>",
    "<div hidden><p>{25}</div><article><h1>~{6}</h1><p>~{55}<p style='display: none'>{20}<p>~{30}</article>",
    "<div role=navigation>{5*}</div><div role=main><h1>~{6}</h1><p>~{42}<p>~{66}</div><div role=contentinfo>{18}</div>",
    # nothing but words and links says what is what
    "<div>{1*}</div><div>{2*}</div><div>{8*}</div><h1>~{7}</h1><p>~{60} {1*}<p>~{12}<p>~{90} {5*}<div>{4} {6*}</div><div>{3*}</div><div>{9}</div>",
    "<div>{4}</div><div>{5*}</div><h1>~{8}</h1><p>~{30}<p>~{22}<p>~{42} {3*}<div>{3} {3*}</div><div>{4*}</div><div>{5}</div>",
    "<td>{3*}<td><p>~{18}<p>~{140} {2*}<p>~{16}<p>~{70}<td>{3} {9*}<td>{5} {15*}<td>{7}",
    "<div>{2*}</div><div>{6*}</div><div>{5*}</div><div>{6*}</div><h2>~{10}</h2><div>~{33}</div><div>~{28}</div><div>{3}</div><div>{2*}</div>",
    "<p>~{197} {3*}",
    "<div>{5*}</div><p>~{120}",
    "<div>{2*}</div><div>{3*}</div><p>~{60}<p>~{80}<div>{6*}</div>",
    "<h1>~{6}</h1><p>~{25}",
    "<p>~{30}<p>~{60}<p>~{45}",
    "<div><p>~{300}</div>",
    "<ul><li>{2*}<li>{2*}<li>{3*}</ul><h1>~{6}</h1><p>~{40}<p>~{40}<ul><li>~{12}<li>~{15}<li>~{11}</ul><p>~{35}<p>{2*} {2*}",
    # nothing worth reading
    "<nav>{4*}</nav><div>{2*}</div><div>{3*}</div><footer>{8}</footer>",
    "<ul><li>{2*}<li>{1*}<li>{3*}</ul><form>{6}</form><div class=footer>{10}</div>",
)
#: Every layout counts at several lengths, so that no number of words decides by itself.
SCALES = (0.6, 1.0, 2.5, 20.0)


def labelled_pages() -> list[str]:
    def page(layout: str, scale: float) -> str:
        def words(m: re.Match) -> str:
            n = max(1, round(int(m[1]) * (scale if int(m[1]) > 9 else 1.0)))
            return f"<a href=x>{'w ' * n}</a>" if m[2] else "w " * n

        return re.sub(r"\{(\d+)(\*?)\}", words, layout).replace("~", MARK)

    return [f"<html><body>{page(x, s)}</body></html>" for x in LAYOUTS for s in SCALES]
